"""A quick share of the registered queries against DuckDB on the smallest tables."""

import glob
import os

import duckdb
import pytest

from fuzzyplace import catalog

SF = "/root/testdata/sf0.001"
QUICK = "edit_pairs gram_sets lemma_bound_check signature_union est_intersection box_sketch box_string_first tree_nodes network_edges road_distances road_filtered landmark_distances text_lm_estimate bucket_estimate matches_rollup fuzzy_join_parts stream_matches_window".split()


def plain(v):
    return round(v, 6) if isinstance(v, float) else v


@pytest.mark.parametrize("name", QUICK)
def test_query_equals_sql(spark, name):
    con = duckdb.connect()
    for f in glob.glob(f"{SF}/*.parquet"):
        con.execute(f"create view {os.path.basename(f)[:-8]} as select * from '{f}'")
    got = catalog.QUERIES[name](spark, SF)
    columns = sorted(got.columns)
    ref = con.sql(catalog.ORACLES[name])
    at = [d[0] for d in ref.description]
    assert sorted(at) == columns
    want = sorted((tuple(plain(r[at.index(c)]) for c in columns) for r in ref.fetchall()), key=repr)
    assert sorted((tuple(plain(r[c]) for c in columns) for r in got.collect()), key=repr) == want


def test_streaming_operators(spark, tmp_path):
    from fuzzyplace.functions.minwise import HashFamily
    from fuzzyplace.streaming import standing

    raw = spark.read.schema(standing.EVENT_SCHEMA).parquet(f"{SF}/events.parquet")
    raw.unionByName(raw.limit(50)).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(standing.EVENT_SCHEMA).parquet(str(tmp_path / "in"))
    once = standing.deduplicated(standing.sightings(stream), ["event_id"])
    run = once.writeStream.format("memory").queryName("once").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    run.awaitTermination()
    assert spark.table("once").count() == raw.select("event_id").distinct().count()
    family = HashFamily(6)
    a, b = (spark.createDataFrame([(1, t)], "leaf_id long, txt string") for t in ("main", "street"))
    none = spark.createDataFrame([], "leaf_id long, sig array<long>")
    step = standing.merge_signatures(standing.merge_signatures(none, a, family), b, family).first()["sig"]
    assert step == standing.merge_signatures(none, a.unionByName(b), family).first()["sig"]
