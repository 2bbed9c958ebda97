"""The pipeline's stages against brute force, on planted cases."""

from __future__ import annotations

import random

import corpus_pipeline
import pytest

from cutwatch.llm import queries
from tests.llm.test_operators import SCHEMA, brute_components, brute_lines, prose


@pytest.fixture(scope="module")
def planted(spark, tmp_path_factory):
    draw = random.Random(9)
    rows = [(i, "\n".join(prose(draw, 20, 3000) for _ in range(4)), "en", f"s{i % 3}", 1) for i in range(120)]
    copy = [(500 + i, rows[i][1], "en", "s0", 1) for i in range(5)]
    near = [(600 + i, rows[10 + i][1].replace("the", "THE") + " tail", "en", "s0", 1) for i in range(5)]
    junk = [(700 + i, " ".join(x + "###" for x in prose(draw, 80).split()), "en", "s1", 1) for i in range(20)]
    short = [(800, "too short", "en", "s1", 1), (801, None, "en", "s1", None), (802, "", None, None, 0)]
    run = "\n".join(prose(draw, 18, 3000) for _ in range(3))
    lines = [(900 + i, prose(draw, 30, 3000) + "\n" + run + "\n" + prose(draw, 30, 3000), "en", "s2", 1) for i in range(4)]
    d = tmp_path_factory.mktemp("sf")
    every = rows + copy + near + junk + short + lines
    spark.createDataFrame(every, SCHEMA).write.parquet(f"file://{d}/documents.parquet")
    labels = [(r[0], int(r[0] not in range(700, 800)), 0) for r in every]
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"file://{d}/labels.parquet")
    return f"file://{d}", every


def test_stages(spark, planted):
    sf, every = planted
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, kept = docs.columns, {}
    for name, stage in corpus_pipeline.STAGES[:4]:
        docs = stage(spark, docs, sf).cache()
        assert docs.columns == columns
        kept[name] = {r.doc_id: r.text for r in docs.collect()}
    clean = {r[0] for r in every if r[0] not in range(700, 900)}
    assert set(kept["quality_rules"]) == clean and set(kept["quality_model"]) == clean
    before = sorted(kept["quality_model"].items())
    assert kept["line_dedup"] == brute_lines(before)
    comp = brute_components(sorted(kept["line_dedup"].items()), 5)
    assert set(kept["near_dedup"]) == {i for i, (_, c) in comp.items() if i == c}
    packed = corpus_pipeline.STAGES[4][1](spark, docs, sf)
    assert {r.doc_id for r in packed.select("doc_id").distinct().collect()} == set(kept["near_dedup"])


def test_run_and_registration(spark, planted):
    sf, every = planted
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:4]:
        docs = stage(spark, docs, sf).cache()
    left = {r.doc_id: r.text for r in docs.collect()}
    pieces = corpus_pipeline.run(spark, sf).toPandas()
    assert set(pieces.doc_id) == set(left)
    for i, own in pieces.groupby("doc_id"):
        own = own.sort_values("start")
        assert own.start.tolist() == [0, *own.length.cumsum().tolist()[:-1]] and own.length.sum() == own.doc_tokens.iloc[0]
    fill = pieces.groupby("sequence_id").agg(n=("length", "sum"), last=("offset", "max"))
    assert fill.n.max() <= 1024 and sum(n != 1024 and n & (n - 1) for n in fill.n) == 0


def test_stages_on_empty_and_clashing_tables(spark, planted):
    sf, _ = planted
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    clash = docs.withColumns({c: docs.doc_id for c in ("_s", "_fence", "_lang", "_r1", "_covers", "_cut", "_kept", "_nth", "n")})
    for name, stage in corpus_pipeline.STAGES[:4]:
        assert stage(spark, docs.limit(0), sf).count() == 0
        out = stage(spark, clash, sf)
        assert out.columns == clash.columns and out.filter("_s <> doc_id or _nth <> doc_id or n <> doc_id").count() == 0
    assert corpus_pipeline.STAGES[4][1](spark, docs.limit(0), sf).count() == 0


def test_registration():
    assert sorted(int(n[2:].split("_")[0]) for n in queries.QUERIES) == list(range(1, 11))
