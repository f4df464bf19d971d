"""Lists of sets that a task cannot hold, of sets with many copies, and word counts where the texts are read."""

import numpy as np
import pytest

from proxgraph.operators import boxes, knn
from proxgraph.sources import sets


def frame(spark, x, ids=None):
    ids = np.arange(len(x)) * 3 + 1 if ids is None else ids
    return spark.createDataFrame([(int(i), r.tolist()) for i, r in zip(ids, x, strict=True)], "id long, vec array<double>")


def lists(df):
    return sorted((r.src, r.rank, r.dst, r.dist) for r in df.collect())


def no_grid(*_):
    raise AssertionError("a grid was dealt")


@pytest.mark.parametrize("same", [True, False])
def test_a_base_that_no_task_holds_is_streamed(spark, monkeypatch, same):
    rng = np.random.default_rng(3)
    x = rng.poisson(rng.gamma(1.0, 3.0, size=(500, 1)), size=(500, 12)).astype(float)  # counts of short and long rows: many ties
    x[40:90] = x[7]
    right = frame(spark, x)
    left = right if same else frame(spark, rng.poisson(3.0, size=(70, 12)).astype(float))
    want = lists(knn.sql_knn(left, right, 5))
    monkeypatch.setattr(knn, "HELD", 1 << 10)
    monkeypatch.setattr(knn, "_grid", no_grid)
    for name, value in (("BOX", 16), ("GROUP", 4), ("ROWS", 64), ("TILE", 24), ("CHUNK", 40)):
        monkeypatch.setattr(boxes, name, value)
    assert lists(knn.exact_knn(left, right, 5, block=64)) == want


@pytest.mark.parametrize("values", [3, 20])
def test_copies_are_searched_once(spark, monkeypatch, values):
    rng = np.random.default_rng(5)
    x = np.concatenate([rng.integers(0, values, size=(300, 3)), np.full((40, 3), 9), [[20, 20, 20]]]).astype(float)
    v = frame(spark, x, rng.permutation(len(x)) * 2)
    want = lists(knn.sql_knn(v, v, 4))
    monkeypatch.setattr(knn, "PRODUCT", 1)
    searched = []
    few = knn._few_dims
    monkeypatch.setattr(knn, "_few_dims", lambda left, right, k, rows, *more: (searched.append(rows), few(left, right, k, rows, *more))[1])
    assert lists(knn.exact_knn(v, v, 4, block=16)) == want
    assert all(n < len(x) / 2 for n in searched) == (values == 3)


def test_word_counts_where_texts_are_read(spark, tmp_path):
    texts = ["a b  a\n\tb c", "", None, " \n ", "é\x0b x  x é", "\xa0 one two  a", "w" * 50]
    for name, ids in (("one", range(7)), ("repeated", (0, 1, 2, 3, 0, 5, 6))):
        spark.createDataFrame(list(zip(ids, texts, strict=True)), "doc_id long, text string").write.parquet(f"{tmp_path}/{name}/documents.parquet")
        got = sets.doc_count256(spark, f"{tmp_path}/{name}")
        want = sets._grouped_counts(spark.read.parquet(f"{tmp_path}/{name}/documents.parquet"))
        assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
        assert (spark.sparkContext.statusTracker() is not None) and ("Explode" in got._jdf.queryExecution().toString() or "explode" in got._jdf.queryExecution().toString()) == (name == "repeated")
