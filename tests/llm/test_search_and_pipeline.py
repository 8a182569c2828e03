from __future__ import annotations

import re

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from timeplane.llm import ann
from timeplane.llm.queries import ORACLES, QUERIES


def exact(ids, x, q, k=20):
    scores = x @ x[ids == q][0]
    scores[ids == q] = -np.inf
    return ids[np.lexsort((ids, -scores))[: min(k, len(ids) - 1)]]


@pytest.mark.parametrize("size", ["sf0.01", "sf0.1"])
def test_recall(size, spark, sf):
    """With the query's own settings; the larger table has five times the vectors that are visited in any case."""
    table = spark.read.parquet(f"{sf}/../{size}/embeddings.parquet")
    rows = table.collect()
    ids, x = np.array([r.vec_id for r in rows]), np.array([r.embedding for r in rows], float)
    found: dict = {}
    for r in ann.search(table).collect():
        found.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    assert set(found) == {i for i in ids.tolist() if i % 20 == 0}
    hits = sum(len({v for _, v, _ in f} & set(exact(ids, x, q).tolist())) for q, f in found.items())
    assert hits >= 0.9 * 20 * len(found), hits / 20 / len(found)
    for q, f in found.items():
        f.sort()
        assert [r for r, _, _ in f] == list(range(1, 21)) and [s for _, _, s in f] == sorted((s for _, _, s in f), reverse=True)
        assert all(abs(s - float(x[ids == v][0] @ x[ids == q][0])) < 1e-12 for _, v, s in f)


def test_awkward_vectors(spark):
    nan, inf = float("nan"), float("inf")
    good = [(20 * i, [1.0, 2.0 + i % 3]) for i in range(4)] + [(i, [1.0, 2.0]) for i in range(1, 50) if i % 20]
    bad = [(100, None), (120, []), (140, [0.0, 0.0]), (160, [nan, 1.0]), (180, [inf, 1.0]), (200, [None, 1.0]), (220, [1.0, 2.0, 3.0]), (None, [1.0, 1.0])]
    table = spark.createDataFrame([(i, v, 0, "s") for i, v in good + bad], "vec_id long, embedding array<double>, slot int, ids string")
    got: dict = {}
    for r in ann.search(table).orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append(r.vec_id)
    ids, x = np.array([i for i, _ in good]), np.array([v for _, v in good])
    assert got == {q: exact(ids, x, q).tolist() for q in (0, 20, 40, 60)}
    few = spark.createDataFrame([(0, [1.0, 0.0]), (1, [0.5, 0.0]), (2, [0.0, 3.0])], "vec_id long, embedding array<double>")
    assert [(r.rank, r.vec_id) for r in ann.search(few).orderBy("rank").collect()] == [(1, 1), (2, 2)]
    assert ann.search(few.filter("vec_id > 5")).count() == 0


@pytest.fixture(scope="module")
def stages(spark, sf, tmp_path_factory):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    out = [docs]
    for i, (_, stage) in enumerate(corpus_pipeline.STAGES):
        path = str(tmp_path_factory.mktemp(f"stage{i}") / "out")
        stage(spark, out[-1], sf).write.parquet(path)
        out.append(spark.read.parquet(path))
    return out


def test_stages_of_the_pipeline(stages, spark, sf):
    rows = [[(r.doc_id, r.text) for r in d.select("doc_id", "text").collect()] for d in stages[:5]]
    assert all(d.columns == stages[0].columns for d in stages[1:5])
    assert set(rows[1]) == {x for x in rows[0] if any(c.isalpha() for c in x[1] or "")}  # prose in known languages stays
    form = lambda t: re.sub(r"[\x20\x09-\x0D]", "", t or "")
    best: dict = {}
    for i, t in rows[1]:
        key = form(t)
        best[key] = min(best.get(key, (1, i)), (-len(t or ""), i))
    assert {i for i, _ in rows[2]} == {i for _, i in best.values()}
    from tests.llm.test_corpus_operators import base_spans, brute_components

    kept = {c for i, _, c, _ in brute_components(rows[2]) if i == c}
    assert {i for i, _ in rows[3]} == kept
    after = dict(rows[4])
    assert len(rows[4]) == len(rows[3]) and all(after[i] == t for i, t in rows[3] if not base_spans(t or ""))
    assert not any(base_spans(t or "") for t in after.values())
    packed = stages[5].groupBy("doc_id").agg(F.sum("length").alias("n"), F.max("doc_tokens").alias("all")).collect()
    assert {r.doc_id for r in packed} == set(after) and all(r.n == r["all"] for r in packed)


def test_run_is_the_stages_in_turn(stages, spark, sf):
    cols = ["doc_id", "start", "length", "ids_crc32", "doc_tokens"]
    whole = corpus_pipeline.run(spark, sf).select(cols)
    assert whole.exceptAll(stages[5].select(cols)).isEmpty() and whole.count() == stages[5].count()


def through(docs, spark, tmp_path):
    out = [docs]
    for i, (_, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, out[-1], "unused").write.parquet(f"{tmp_path}/{i}")
        out.append(spark.read.parquet(f"{tmp_path}/{i}"))
    return out


def test_awkward_rows_through_the_pipeline(spark, tmp_path):
    from tests.llm.test_corpus_operators import ROWS

    rows = [(i, t, "en" if n % 3 else None, "s", len(t or ""), n, f"_id {n}") for n, (i, t) in enumerate(ROWS)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, rid int, _id string")
    out = through(docs, spark, tmp_path)
    assert all(d.columns == docs.columns for d in out[:5])
    first = {r.rid: r for r in out[1].collect()}
    assert set(first) == {n for n, (_, t) in enumerate(ROWS) if any(c.isalpha() for c in t or "")} and all(r.lang == "en" for r in first.values())
    texts = lambda d: sorted(((r.doc_id is None, r.doc_id or 0), re.sub(r"[\x20\x09-\x0D]", "", r.text)) for r in d.collect())
    form = {re.sub(r"[\x20\x09-\x0D]", "", t): None for _, t in texts(out[1])}
    assert sorted(t for _, t in texts(out[2])) == sorted(form)  # one row of each text
    assert len(texts(out[3])) <= len(texts(out[2])) and out[4].count() == out[3].count()
    packed = out[5].collect()
    assert {r.doc_id for r in packed} == {r.doc_id for r in out[4].collect()} and all(0 < r.length <= 4096 for r in packed)


def test_empty_tables_through_the_pipeline(spark, tmp_path):
    none = spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")
    assert [d.count() for d in through(none, spark, tmp_path)] == [0] * 6


def test_names():
    assert {re.match(r"op(\d+)_", n)[1] for n in QUERIES} == set(map(str, range(1, 11)))
    assert set(ORACLES) <= set(QUERIES) and [n for n, _ in corpus_pipeline.STAGES]
