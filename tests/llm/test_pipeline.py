"""The pipeline's stages, each on its own input, and whole."""

import collections
import re

from pyspark.sql import functions as F

import corpus_pipeline as cp
from heatlens.llm import quality, secrets

SF = "/root/testdata/sf0.001"


def test_stages_take_effect(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns = docs.columns
    for i, (name, stage) in enumerate(cp.STAGES):
        out = stage(spark, docs, SF)
        before, after = (f.collect() for f in (docs, out))
        if i + 1 < len(cp.STAGES):
            assert out.columns == columns and all(r["n_chars"] == len(r["text"]) for r in after), name
        ids = {r["doc_id"] for r in after}
        if name == "quality_rules":
            assert ids == {r["doc_id"] for r in quality.judge(docs).where("kept").collect()}
        elif name == "near_duplicates":
            sets = {r["doc_id"]: frozenset(zip(*[re.findall(r"[^\x20\x09-\x0D]+", r["text"].lower())[k:] for k in range(5)])) for r in before}
            kept = [sets[k] for k in ids]
            assert all(5 * len(sets[k] & s) >= 4 * len(sets[k] | s) or k in ids for k in sets for s in [max(kept, key=lambda s: len(sets[k] & s) / max(1, len(sets[k] | s)))])
            assert not any(5 * len(a & b) >= 4 * len(a | b) for j, a in enumerate(kept) for b in kept[:j])
        elif name == "repeated_passages":
            seen = collections.Counter(t[k : k + 200] for r in before for t in [r["text"].encode()] for k in range(len(t) - 199))
            assert all(seen[t[k : k + 200]] < 2 for r in after for t in [r["text"].encode()] for k in range(len(t) - 199))
        elif name == "secret_scan":
            assert secrets.scan(out).where("n_assign + n_access + n_hex > 0").count() == 0 and len(after) == len(before)
        else:
            assert ids == {r["doc_id"] for r in before} and len({(r["sequence_id"], r["offset"]) for r in after}) == len(after)
        docs = spark.createDataFrame(after, out.schema)


def test_run_and_edges(spark, docs, no_docs):
    assert cp.run(spark, SF).count() > 0
    for frame in (docs, no_docs):
        out = frame.select(*cp.COLUMNS)
        for _, stage in cp.STAGES:
            out = stage(spark, out, SF)
        assert out.count() >= 0
    unnamed = docs.where("doc_id = 5").withColumn("doc_id", F.lit(None).cast("long")).select(*cp.COLUMNS)
    assert [r["doc_id"] for r in cp.near_duplicates(spark, unnamed, SF).collect()] == [None]
    twice = docs.where("doc_id = 8").select(*cp.COLUMNS)
    assert cp.near_duplicates(spark, twice.union(twice), SF).count() == 1
    two = spark.createDataFrame([(3, "a b c d e f g h"), (5, "q r s t u v w x"), (5, "a b c d e f g h")], "doc_id long, text string").selectExpr("doc_id", "text", "'' AS lang", "'' AS source", "0L AS n_chars")
    assert sorted((r["doc_id"], r["text"][0]) for r in cp.near_duplicates(spark, two, SF).collect()) == [(3, "a"), (5, "q")]
