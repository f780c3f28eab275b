"""Nearest vectors: block by block inside tasks, against all pairs in SQL expressions."""

import numpy as np
import pytest

from zoneroute.sources import standins


def _arcs(df):
    return sorted(map(tuple, df.select("u", "v", "w", "is_pref", "x").collect()))


def test_blocks_equal_all_pairs(spark, tmp_path, monkeypatch):
    """Copies (equal weights, ties by id), a label of one vector, more vectors than a block has rows."""
    rng = np.random.default_rng(3)
    rows = [(int(7 * i % 401), [float(c) for c in rng.normal(size=5)] if i % 4 else [1.0, 2.0, 0.5, 0.0, -1.0], int(i % 3) if i else 5) for i in range(300)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").write.parquet(str(tmp_path / "embeddings.parquet"))
    monkeypatch.setattr(standins, "_COLUMNS", 64)
    fast = _arcs(standins.knn_net(spark, str(tmp_path)))
    monkeypatch.setattr(standins, "VECTOR_NUMBERS", 0)
    assert fast == _arcs(standins.knn_net(spark, str(tmp_path)))


def test_pairs_are_not_joined(spark, tiny, monkeypatch):
    """All pairs as rows of a join took more than the driver's time at 1 GB."""

    def refuse(_):
        raise AssertionError("pairs were joined")

    monkeypatch.setattr(standins, "_all_pairs", refuse)
    assert standins.knn_net(spark, tiny).count() > 0


def test_vector_without_direction(spark, tmp_path):
    rows = [(1, [1.0, 0.0], 0), (2, [0.0, 0.0], 0)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").write.parquet(str(tmp_path / "embeddings.parquet"))
    with pytest.raises(Exception, match="no direction"):
        standins.knn_net(spark, str(tmp_path)).collect()


def test_one_label_gives_distinct_neighbours(spark, tmp_path, monkeypatch):
    """With one label, the label is its own successor: each pair was ranked twice, and half of the neighbours were missing."""
    rows = [(i, [float(i), 1.0, float(i * i % 7)], 0) for i in range(6)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").write.parquet(str(tmp_path / "embeddings.parquet"))
    for bound in (standins.VECTOR_NUMBERS, 0):
        monkeypatch.setattr(standins, "VECTOR_NUMBERS", bound)
        assert standins.knn_net(spark, str(tmp_path)).groupBy("u").count().filter("count < 4").count() == 0
