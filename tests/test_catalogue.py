"""Every registered query with an oracle agrees with DuckDB on the smallest tables (the cheap ones here, all by the driver)."""

import os

import pytest

from duograph import catalogue

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CHEAP = (
    "flagship_dual_triangle graph_succession graph_handoff graph_trade graph_supply labels_hash label_dictionary compatible_edges symmetrise degree_profile two_cycles"
    " three_cycles k_hop_3 candidate_masks support_superstep_1 label_pair_cube update_rate_sliding user_sessions handoff_asof_version net_updates_last_wins apply_updates"
).split()


@pytest.mark.skipif(not os.path.isdir(SF), reason="no test tables")
@pytest.mark.parametrize("name", CHEAP)
def test_agrees_with_sql(spark, name):
    import duckdb

    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    got = catalogue.queries()[name](spark, SF)
    cols = sorted(got.columns)
    want = con.execute(catalogue.oracle_sql()[name])
    names = [d[0] for d in want.description]
    assert sorted(names) == cols
    key = lambda rows: sorted(rows, key=repr)
    assert key(tuple(r[c] for c in cols) for r in got.collect()) == key(tuple(r[names.index(c)] for c in cols) for r in want.fetchall())


def test_streaming_replay_and_restart(spark, tmp_path):
    from pyspark.sql import functions as F

    from duograph.model import GraphSnapshot
    from duograph.operators.delta import DeltaMatcher
    from duograph.plans.query import QueryGraph
    from duograph.streaming.run import StreamingMatcher, update_stream
    from duograph.streaming.store import VersionedStore

    q = QueryGraph((0, 1, 2, 3), ((0, 1), (1, 2), (2, 0), (2, 3)))
    v = spark.createDataFrame([(1, 0), (2, 1), (3, 2), (4, 1), (5, 3)], "vid long, label int")
    g = GraphSnapshot.of(v, spark.createDataFrame([(1, 2), (3, 5)], "src long, dst long"))
    rows = [(0, "+", 2, 3), (1, "+", 3, 1), (2, "-", 2, 3)]
    for i, r in enumerate(rows):
        u = spark.createDataFrame([r], "seq long, op string, src long, dst long").withColumn("ts", F.lit("2024-01-01 00:00:00").cast("timestamp_ntz"))
        u.coalesce(1).write.mode("append").parquet(str(tmp_path / "updates"))
    store = VersionedStore(spark, str(tmp_path / "store"))
    run = StreamingMatcher(DeltaMatcher(q), g, store)
    run.start(update_stream(spark, str(tmp_path / "updates")), str(tmp_path / "checkpoint")).awaitTermination()
    got = {(r["version"], r["change"]) for r in store.read_all("match_delta", store.version()).collect()}
    assert got == {(1, "+"), (2, "-")} and store.version() == 2
    run.step(spark.createDataFrame([rows[0]], "seq long, op string, src long, dst long"), 1)
    assert store.version() == 2
    # a new matcher for every batch finds graph and matches in the store; with and without a base between
    for every in (1, 2, 16):
        again = VersionedStore(spark, str(tmp_path / f"again{every}"))
        for k, r in enumerate(rows):
            StreamingMatcher(DeltaMatcher(q), g, again, base_every=every).step(spark.createDataFrame([r], "seq long, op string, src long, dst long"), k)
        delta = again.read_all("match_delta", again.version()).collect()
        assert {(r["version"], r["change"]) for r in delta} == {(1, "+"), (2, "-")}
        last = StreamingMatcher(DeltaMatcher(q), g, again)
        assert last.state.matches.count() == 0 and last.version == 2
        assert {(r["src"], r["dst"]) for r in last.state.graph.edges.collect()} == {(1, 2), (3, 5), (3, 1)}


def test_readers(spark, tmp_path):
    from duograph.sources.readers import arc_lines, edge_list

    (tmp_path / "e.txt").write_text("# a comment\n1 2\n2\t3\n\n2 2\n1,2\n")
    (tmp_path / "r.gr").write_text("c road\np sp 3 2\na 1 2 7\na 2 3 9\n")
    assert sorted(map(tuple, edge_list(spark, str(tmp_path / "e.txt")).collect())) == [(1, 2), (2, 3)]
    assert edge_list(spark, str(tmp_path / "e.txt"), "symmetric").count() == 4
    assert sorted(map(tuple, arc_lines(spark, str(tmp_path / "r.gr")).collect())) == [(1, 2), (2, 3)]


def test_entry_survives_without_the_optional_part():
    import subprocess
    import sys

    code = "import sys; sys.modules['corpus_pipeline'] = None; import __spark_entry__ as e; assert 'graph_trade' in e.queries() and not any(k.startswith('op') for k in e.queries()); assert e.oracle_sql()"
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    assert subprocess.run([sys.executable, "-c", code], cwd=root).returncode == 0


@pytest.mark.parametrize("name", ["appear_dissolve", "walkthrough_states", "dual_relation_recursive_sql"])
def test_reads_a_given_table(spark, tmp_path, name):
    """Without tables there is nothing to work on; before, these queries made their data up."""
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        catalogue.queries()[name](spark, str(tmp_path)).collect()


def test_update_trace_reads_a_given_table(spark, tmp_path):
    """Before, the update trace worked on six made-up edges and never looked for a table."""
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        catalogue.queries()["trace_update_walkthrough"](spark, str(tmp_path)).collect()
