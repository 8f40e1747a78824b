"""Stages of the corpus pipeline, held against their operators and brute force, and SQL of scans."""

import os
from collections import Counter

import pytest

import corpus_pipeline
from test_search_and_dedup import components, shingle_set
from tsubset.llm import decontamination, mil_quality
from tsubset.llm.queries import ORACLE_SQL, QUERIES

D = "/root/testdata/sf0.001"


def test_stages(spark, tmp_path):
    docs = spark.read.parquet(f"{D}/documents.parquet")
    cols, seen = docs.columns, {}
    for name, stage in corpus_pipeline.STAGES:
        before = docs
        stage(spark, docs, D).write.parquet(str(tmp_path / name.split()[0]))
        docs = spark.read.parquet(str(tmp_path / name.split()[0]))
        assert docs.columns[: len(cols)] == cols and (name == "sharding" or docs.columns == cols)
        seen[name] = (before, docs)
    rows = lambda df: Counter(r["doc_id"] for r in df.select("doc_id").collect())
    before, after = seen["quality classifier"]
    labels = spark.read.parquet(f"{D}/labels.parquet")
    good = mil_quality.classify(before.select("doc_id", "text"), labels).where("predicted = 1")
    assert rows(after) == rows(good)
    before, after = seen["SimHash near-dedup"]
    sets = {r["doc_id"]: shingle_set(r["text"]) for r in before.collect()}
    alike = [(a, b) for a in sets for b in sets if a < b and (sets[a] == sets[b] or 9 * len(sets[a] & sets[b]) >= 4 * (len(sets[a]) + len(sets[b])))]
    assert rows(after) == Counter(set(components(alike, sorted(sets)).values()))
    before, after = seen["benchmark decontamination"]
    items = [(r["item_id"], r["text"]) for r in spark.read.parquet(f"{D}/benchmark.parquet").collect()]
    matcher = decontamination.Matcher(items, decontamination.MatchSpec())
    clean = [r["doc_id"] for r in before.collect() if not any(decontamination.normal(t) in decontamination.normal(r["text"]) for _, t in items)]
    assert set(rows(after)) <= set(clean) and all(not matcher.matches(r["text"]) for r in after.collect())
    before, after = seen["mixing sources to target weights"]
    words = lambda df: sum(len(r["text"].split()) for r in df.collect())
    assert words(after) == pytest.approx(1.5 * words(before), rel=0.02) and max(rows(after).values()) <= 2
    before, after = seen["sharding"]
    assert rows(before) == rows(after) and {r["shard"] for r in after.select("shard").distinct().collect()} == set(range(24))


def test_run(spark):
    out = corpus_pipeline.run(spark, D)
    assert out.count() > 0 and "shard" in out.columns


@pytest.mark.parametrize("name", sorted(ORACLE_SQL))
def test_sql(spark, name):
    import duckdb

    c = duckdb.connect()
    for t in ("documents", "embeddings"):
        p = f"{D}/{t}.parquet"
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{p + '/*.parquet' if os.path.isdir(p) else p}')")
    df = QUERIES[name](spark, D)
    rel = c.execute(ORACLE_SQL[name])
    cols = [x[0] for x in rel.description]
    plain = lambda names, r: tuple(f"{v:.9g}" if isinstance(v, float) else str(v) for _, v in sorted(zip(names, r)))
    assert sorted(plain(df.columns, r) for r in df.collect()) == sorted(plain(cols, r) for r in rel.fetchall())
