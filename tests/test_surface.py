"""Sources, SQL surface, relational operators, and a sample of the registered queries against their SQL."""

import glob
import os

import duckdb
import pytest
from conftest import SF_TINY
from graphs import A, B, example
from pyspark.sql import functions as F

from eventrules import catalog
from eventrules.functions import sqlapi
from eventrules.functions.clock import delta_ticks
from eventrules.operators import relational
from eventrules.operators.focus import Focus, approx_support
from eventrules.plans.matching import focus_occurrences
from eventrules.sources import edgelist, store, synth


def test_edge_lists(spark, tmp_path):
    (tmp_path / "edges.txt").write_text("# a comment\n1 2 e 3-5\n2 3 f 1\n")
    spark.dataSource.register(edgelist.EdgeListSource)
    want = {(1, 2, "e", 3), (1, 2, "e", 4), (1, 2, "e", 5), (2, 3, "f", 1)}
    assert {tuple(r) for r in spark.read.format("edgelist").load(str(tmp_path / "edges.txt")).collect()} == want
    assert {tuple(r) for r in edgelist.read_text(spark, str(tmp_path / "edges.txt")).collect()} == want
    edges = edgelist.read_text(spark, str(tmp_path / "edges.txt"))
    for fmt in ("parquet", "json", "orc", "csv"):
        writer = edges.write.option("header", "true") if fmt == "csv" else edges.write
        writer.format(fmt).save(str(tmp_path / fmt))
        assert {tuple(r) for r in store.read_edges(spark, str(tmp_path / fmt), fmt).collect()} == want
    store.write_edges(edges, str(tmp_path / "store"))
    assert spark.read.parquet(str(tmp_path / "store")).count() == 4


def test_generator_is_reproducible(spark):
    one, two = (synth.traffic(spark, 200, 100, 6, persistence=3, seed=4) for _ in range(2))
    assert one.edges.exceptAll(two.edges).isEmpty()
    per_tick = {r.t: r.n_edges for r in synth.density(one).collect()}
    assert per_tick[1] == per_tick[2] == per_tick[3] and set(per_tick) == set(range(1, 7))


def test_sql_measures_and_udtf(spark):
    occ = focus_occurrences(example(spark), {"A": A, "B": B})
    rules = spark.createDataFrame([("A", "B", 2)], "lhs_id string, rhs_id string, delta int")
    sqlapi.create_views(example(spark), occ, rules)
    row = sqlapi.measures(spark, 3, 5).first()
    assert (row.n_min, row.n_lhs) == (4, 5)
    assert [r[0] for r in spark.sql("SELECT t FROM unpack_run(2, 4)").collect()] == [2, 3, 4]
    grown = spark.sql("""SELECT * FROM spawn_event('{"labels": ["member"], "edges": []}', '[["member", "checkin", "poi"]]')""").collect()
    assert len(grown) == 1 and grown[0].n_edges == 1


def test_relational(spark):
    occ = spark.createDataFrame([("a", 1, 1), ("a", 1, 5), ("b", 1, 4), ("b", 2, 2)], "pattern_id string, node long, t int")
    a, b = occ.where("pattern_id = 'a'"), occ.where("pattern_id = 'b'")
    assert [tuple(r) for r in relational.within_delta(a, b, 3).select("node", "t1", "t2").collect()] == [(1, 1, 4)]
    latest = {(r.node, r.t): r.lhs_t for r in relational.latest_before(a, b, ["node"]).collect()}
    assert latest == {(1, 4): 1, (2, 2): None}
    assert relational.pair_events(occ.select("pattern_id").distinct()).count() == 2
    labelled = relational.label_nodes(occ, [("one", F.col("node") == 1)], "other")
    assert {r.label for r in labelled.collect()} == {"one", "other"}
    windows = spark.createDataFrame([(1, 1, 4), (1, 2, 3)], "node long, t1 int, t2 int")
    assert relational.windows_in(windows, windows).count() == 3
    assert relational.join_at_tick(a, b, "merge").count() == 0
    assert relational.with_zero_support(spark.createDataFrame([("a",), ("z",)], "pattern_id string"), occ.groupBy("pattern_id").count()).where("count = 0").count() == 1
    assert approx_support(occ, 2, 5, 1.0).count() == 2
    assert delta_ticks(2, "hour") == 48
    with pytest.raises(ValueError):
        delta_ticks(1, "month")


def test_focus(spark):
    g = example(spark)
    assert Focus("member", 2).resolve(g).count() == 2
    assert {r.node for r in Focus("member").resolve(g).collect()} == {1, 2, 3}


@pytest.mark.parametrize("name", ["pair_rule_matrix", "focus_occ_path", "match_runs", "chain_vs_dual", "mine_b1", "case_trend_rule", "attack_rule", "support_report_cube", "overlap_join", "prediction_rate", "stream_rule_counters", "synthetic_density"])
def test_registered_queries(spark, name):
    con = duckdb.connect()
    for p in glob.glob(f"{SF_TINY}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM read_parquet('{p}')")
    got = catalog.queries()[name](spark, SF_TINY)
    want = con.execute(catalog.oracle_sql()[name])
    columns = [c[0] for c in want.description]
    key = lambda row: tuple(f"{v:.6f}" if isinstance(v, float) else str(v) for v in row)
    assert sorted(columns) == sorted(got.columns)
    assert sorted(map(key, got.select(*[f"`{c}`" for c in columns]).collect())) == sorted(map(key, want.fetchall()))


def _events(spark, path, rows):
    """An events table of (event_id, user_id, event_type, day), and what is expected of it from DuckDB."""
    made = spark.createDataFrame(rows, "event_id long, user_id long, event_type string, day int")
    made = made.selectExpr("event_id", "timestampadd(DAY, day - 1, timestamp'2024-01-01 12:00:00') AS ts", "user_id", "event_type", "'{\"k\": 1}' AS props")
    made.coalesce(1).write.parquet(f"{path}/events.parquet")
    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM read_parquet('{path}/events.parquet/*.parquet')")
    return con


def test_synthetic_density_is_made_from_the_events(spark, tmp_path):
    con = _events(spark, tmp_path, [(5, 1, "view", 1), (5, 1, "view", 1), (6, 2, "click", 3), (7, 3, "view", 29), (None, 3, "view", 2)])
    got = sorted(tuple(r) for r in catalog.queries()["synthetic_density"](spark, str(tmp_path)).collect())
    assert got == sorted(con.execute(catalog.oracle_sql()["synthetic_density"]).fetchall())
    assert got == [(1, 1), (2, 1), (3, 2), (4, 2), (5, 1), (6, 1), (29, 1), (30, 1)]


DAY = 86_400_000


def test_anytime_curve_is_counted_over_the_events(spark, tmp_path):
    # view, purchase: known at once, lost on day 2 (1 of 2), known again on day 3; click, signup: known on day 5
    acts = [(1, "view", 1), (1, "purchase", 1), (2, "view", 2), (2, "purchase", 3), (3, "click", 4), (3, "signup", 5), (4, "error", 6)]
    con = _events(spark, tmp_path, [(i, u, e, day) for i, (u, e, day) in enumerate(acts)])
    got = {r.elapsed_ms: r.quality for r in catalog.queries()["anytime_quality"](spark, str(tmp_path)).collect()}
    assert got == dict(con.execute(catalog.oracle_sql()["anytime_quality"]).fetchall())
    assert got == {DAY: 0.5, 2 * DAY: 0.0, 3 * DAY: 0.5, 5 * DAY: 1.0}


def test_time_to_quality_is_counted_over_the_events(spark, tmp_path):
    con = _events(spark, tmp_path, [(0, 1, "view", 1), (1, 1, "purchase", 1), (2, 3, "click", 4), (3, 3, "signup", 5)])
    got = [tuple(r) for r in catalog.queries()["time_to_quality"](spark, str(tmp_path)).collect()]
    assert got == con.execute(catalog.oracle_sql()["time_to_quality"]).fetchall() == [(5 * DAY,)]


def test_curve_of_a_given_log(spark):
    from eventrules.plans import anytime

    log = [(100, "add", "a", "b", 0.9), (200, "add", "a", "c", 0.6), (250, "drop", "a", "c", 0.6), (250, "add", "d", "c", 0.8), (900, "add", "d", "e", 0.7)]
    log = spark.createDataFrame([(ms, e, a, b, 1, 0.1, c) for ms, e, a, b, c in log], anytime.LOG_SCHEMA)
    curve = anytime.quality_curve(log, spark.createDataFrame([("a", "b", 0.9), ("d", "c", 0.8), ("d", "e", 0.7)], "lhs_id string, rhs_id string, conf double"))
    assert [(r.elapsed_ms, round(r.quality, 6)) for r in curve.orderBy("elapsed_ms").collect()] == [(100, 0.375), (250, 0.708333), (900, 1.0)]
    assert anytime.time_to_quality(curve, 0.7).first()[0] == 250


def test_neighbourhood_keeps_tree_matches(spark):
    from eventrules.plans.neighbourhood import around

    g, one = example(spark, static=True), spark.createDataFrame([(3,)], "node long")
    near = around(g, one, 2)
    assert near.edges.count() < g.edges.count()
    for p in (A, B):
        key = lambda df: {(r.node, r.t) for r in df.collect()}
        assert key(focus_occurrences(near, {"p": p}, focus=one)) == key(focus_occurrences(g, {"p": p}, focus=one))


def test_stream_alerts(spark, tmp_path):
    from eventrules.streaming import monitor

    events = spark.sql("""SELECT cast(user as long) user_id, kind event_type, '{"k": 1}' props, cast(ts as timestamp) ts FROM VALUES
        (1, 'click', '2024-01-01 10:00:00'), (1, 'signup', '2024-01-02 09:00:00'), (2, 'click', '2024-01-01 08:00:00'), (3, 'view', '2024-01-20 00:00:00') t(user, kind, ts)""")
    events.coalesce(1).write.parquet(str(tmp_path / "events"))
    stream = monitor.tick_edges(monitor.replay(spark, str(tmp_path / "events"), events.schema), "2024-01-01", lateness="0 seconds")
    sides = [monitor.focus_events(stream, "click", "signup").where(f"side = {s}") for s in (0, 1)]
    run = monitor.alerts(*sides, delta=2).writeStream.format("memory").queryName("alerts").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    run.awaitTermination()
    assert [tuple(r) for r in spark.sql("SELECT node, t1, deadline, t2 FROM alerts").collect()] == [(1, 1, 3, 2)]


def test_entry(spark):
    assert catalog.entry(spark, SF_TINY).count() == 20
