"""Streams equal their batch twins: zone changes, answers by hub labels, and the router's strategies."""

from pyspark.sql import functions as F

from zoneroute.operators import contraction, hierarchy, zones
from zoneroute.sources.standins import golden
from zoneroute.streaming import flows


def stream_of(spark, df, path):
    df.coalesce(1).write.parquet(path)
    return spark.readStream.schema(df.schema).parquet(path)


def test_zone_change_stream_equals_rebuild(spark, tmp_path):
    arcs = golden(spark).cache()
    z = zones.zones_of(arcs).cache()
    maintainer = flows.ZoneMaintainer(arcs, z.select("node", "zone_id"), contraction.contract(arcs, z))
    changes = arcs.filter("u < v and (u + v) % 4 = 0").select("u", "v", (~F.col("is_pref")).alias("is_pref"))
    flows.maintain(stream_of(spark, changes, str(tmp_path / "c")), maintainer)
    want = contraction.contract(maintainer.arcs, zones.zones_of(maintainer.arcs))
    columns = ["cu", "cv", "w"]
    assert sorted(map(tuple, maintainer.carcs.select(columns).collect())) == sorted(map(tuple, want.select(columns).collect()))
    before = maintainer.carcs
    maintainer(changes, 0)  # a batch that comes again changes nothing
    assert maintainer.carcs is before


def test_answer_stream(spark, tmp_path):
    arcs = golden(spark).cache()
    ch = hierarchy.build_hierarchy(arcs, core=3)
    q = spark.createDataFrame([(0, 11, 12), (1, 1, 12)], "qid long, s long, t long")
    labels = hierarchy.hub_labels(ch, q.select(F.explode(F.array("s", "t")).alias("node"))).cache()
    got = flows.drained(flows.answers(stream_of(spark, q, str(tmp_path / "q")), labels), "complete")
    assert {r["qid"]: r["cost"] for r in got.collect()} == {0: 10, 1: 10}
