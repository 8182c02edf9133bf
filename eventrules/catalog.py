"""The registered queries over the given tables, each next to the SQL that must give the same rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from eventrules.functions import sqlapi, udf
from eventrules.functions.clock import tick
from eventrules.graph import Horizon, TemporalGraph, node_key
from eventrules.operators import measures, occurrence, relational
from eventrules.operators.focus import Focus
from eventrules.plans import anytime, baselines, lattice, matching, maximal, miner, neighbourhood, packing, predict
from eventrules.plans.pattern import Pattern
from eventrules.sources import adapters, synth
from eventrules.sources.store import load, scratch_dir

Query = Callable[[SparkSession, str], DataFrame]
_QUERIES: dict[str, Query] = {}
_SQL: dict[str, str] = {}

TYPES = ("click", "error", "purchase", "signup", "view")
DAYS = adapters.ACTIVITY_DAYS


def query(sql: str | None = None):
    def register(f: Query) -> Query:
        _QUERIES[f.__name__] = f
        if sql is not None:
            _SQL[f.__name__] = sql
        return f

    return register


# -- shared pieces -----------------------------------------------------------------------------------
EV = """ev AS (SELECT DISTINCT user_id AS u, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, event_type AS e,
    CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) + 1 AS INTEGER) AS t FROM events)"""
EH = """ev AS (SELECT DISTINCT user_id AS u, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, event_type AS e,
    CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) * 24 + hour(ts) + 1 AS INTEGER) AS t FROM events)"""
SHIP = """ship AS (SELECT DISTINCT l_suppkey AS s, l_partkey AS p, p_type AS ty,
    CAST((year(l_shipdate) - 1995) * 12 + month(l_shipdate) AS INTEGER) AS t FROM lineitem JOIN part ON l_partkey = p_partkey)"""


def single(e: str) -> Pattern:
    return Pattern.parse(f"(*u:user)-[{e}]->(i:item)")


def star(*types: str) -> Pattern:
    return Pattern.parse(", ".join(f"(*u:user)-[{e}]->(i{n}:item)" for n, e in enumerate(types)))


CO_ITEM = Pattern.parse("(*u:user)-[view]->(k:item), (w:user)-[purchase]->(k)")


def named(occ: DataFrame) -> DataFrame:
    """Occurrences with source keys instead of node ids."""
    return occ.select("pattern_id", node_key(F.col("node")).alias("node"), "t")


def six(*names: str) -> list:
    return [F.round(F.col(n), 6).alias(n) for n in names]


def rules_of(spark: SparkSession, *rules: tuple[str, str, int]) -> DataFrame:
    return spark.createDataFrame(list(rules), "lhs_id string, rhs_id string, delta int")


def windows_sql(ctes: str, lhs: str, rhs: str, delta: int, total: str) -> str:
    """One rule's measures; ``lhs`` and ``rhs`` are selects of (node, t)."""
    return f"""WITH {ctes}, l AS (SELECT DISTINCT node, t FROM ({lhs})), r AS (SELECT DISTINCT node, t FROM ({rhs})),
        s AS (SELECT node, t, 0 AS side FROM l UNION ALL SELECT node, t, 1 FROM r),
        w AS (SELECT *, lag(t) OVER (PARTITION BY node ORDER BY t, side) AS bt, lag(side) OVER (PARTITION BY node ORDER BY t, side) AS bs FROM s)
        SELECT n_min, n_lhs, round(n_min / ({total}), 6) AS supp, round(n_min / n_lhs, 6) AS conf FROM
        (SELECT CAST(count(*) FILTER (side = 1 AND bs = 0 AND t - bt <= {delta}) AS BIGINT) AS n_min, CAST(count(*) FILTER (side = 0) AS BIGINT) AS n_lhs FROM w)"""


def one_rule(graph: TemporalGraph, lhs: Pattern, rhs: Pattern, delta: int, n_candidates: int, **options) -> DataFrame:
    occ = matching.focus_occurrences(graph, {"l": lhs, "r": rhs}, **options)
    out = measures.rule_measures(occ, rules_of(graph.edges.sparkSession, ("l", "r", delta)), n_candidates, graph.horizon.T)
    return out.select("n_min", "n_lhs", *six("supp", "conf"))


def users(spark: SparkSession, d: str) -> int:
    return load(spark, d, "events").select("user_id").distinct().count()


USERS_DAYS = f"((SELECT count(DISTINCT user_id) FROM events) * {DAYS}.0)"


def all_pairs(spark: SparkSession, delta: int, types=TYPES) -> DataFrame:
    return rules_of(spark, *[(a, b, delta) for a in types for b in types if a != b])


def pairs_sql(ctes: str, delta: str, extra: str = "", where: str = "") -> str:
    """All ordered pairs of single-edge events of ``ev``."""
    return f"""WITH {ctes}, o AS (SELECT DISTINCT e, u, t FROM ev {where}), p AS (SELECT a.e AS lhs_id, b.e AS rhs_id, d.delta FROM (SELECT DISTINCT e FROM o) a, (SELECT DISTINCT e FROM o) b, (SELECT unnest([{delta}]) AS delta) d WHERE a.e <> b.e),
        s AS (SELECT lhs_id, rhs_id, delta, u, t, 0 AS side FROM o JOIN p ON e = lhs_id UNION ALL SELECT lhs_id, rhs_id, delta, u, t, 1 FROM o JOIN p ON e = rhs_id),
        w AS (SELECT *, lag(t) OVER x AS bt, lag(side) OVER x AS bs FROM s WINDOW x AS (PARTITION BY lhs_id, rhs_id, delta, u ORDER BY t, side)),
        m AS (SELECT lhs_id, rhs_id, CAST(delta AS INTEGER) AS delta, CAST(count(*) FILTER (side = 1 AND bs = 0 AND t - bt <= delta) AS BIGINT) AS n_min, CAST(count(*) FILTER (side = 0) AS BIGINT) AS n_lhs FROM w GROUP BY ALL)
        {extra}"""


# -- the graph ---------------------------------------------------------------------------------------
@query(f"WITH {EV} SELECT 'user' AS src_label, e AS elabel, 'item' AS dst_label, CAST(count(*) AS BIGINT) AS n_edges FROM ev GROUP BY e")
def label_census(spark: SparkSession, d: str) -> DataFrame:
    return lattice.label_census(adapters.activity(spark, d)).drop("n_sources")


@query(f"WITH {EV} SELECT u AS src, e AS elabel, CAST(k AS BIGINT) AS dst FROM ev WHERE t = 7")
def snapshot_edges(spark: SparkSession, d: str) -> DataFrame:
    return adapters.activity(spark, d).snapshot(7).select(node_key(F.col("src")).alias("src"), "elabel", node_key(F.col("dst")).alias("dst"))


@query("""WITH x AS (SELECT DISTINCT conv_id, role, CAST(turn + 1 AS INTEGER) AS t FROM conversations WHERE role IS NOT NULL AND conv_id IS NOT NULL)
    SELECT t, role, CAST(count(*) AS BIGINT) AS n FROM x GROUP BY t, role""")
def conversation_census(spark: SparkSession, d: str) -> DataFrame:
    return adapters.turns(spark, d).edges.groupBy("t", F.col("elabel").alias("role")).agg(F.count("*").alias("n"))


@query("""WITH x AS (SELECT DISTINCT o_orderkey AS o, o_custkey AS c, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) + 1 AS INTEGER) AS t FROM orders),
    r AS (SELECT t, CAST(dense_rank() OVER (ORDER BY t) AS INTEGER) AS a FROM (SELECT DISTINCT t FROM x)) SELECT a AS t, CAST(count(*) AS BIGINT) AS n FROM x JOIN r USING (t) GROUP BY a""")
def active_clock(spark: SparkSession, d: str) -> DataFrame:
    """Orders by day, on a clock that skips days without any."""
    from eventrules.functions.clock import to_active

    day = (F.datediff(F.col("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date")) + 1).cast("int")
    edges = load(spark, d, "orders").select(F.col("o_custkey").cast("long").alias("src"), F.col("o_orderkey").cast("long").alias("dst"), day.alias("t")).distinct()
    return to_active(edges, Horizon(4_000, "day"))[0].groupBy("t").agg(F.count("*").alias("n"))


def _scramble_sql(x: str, salt: int) -> str:
    one = f"(({x}) * 48271 + {salt * 7919 + 11}) % 2147483647"
    return f"(({one}) * 48271 + ({one}) // 127 + {salt}) % 2147483647"


@query(f"""WITH r AS (SELECT DISTINCT event_id AS x, CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) + 1 AS INTEGER) AS k FROM events WHERE event_id IS NOT NULL),
    x AS (SELECT CAST(k + i AS INTEGER) AS t, x FROM r, (SELECT unnest(range(4)) AS i) WHERE k + i BETWEEN 1 AND {DAYS}),
    m AS (SELECT DISTINCT t, ({_scramble_sql("x", 1)}) % 890 AS v, ({_scramble_sql("x", 2)}) % 100 AS p, ({_scramble_sql("x", 3)}) % 4 = 0 AS stops FROM x)
    SELECT t, CAST(count(*) AS BIGINT) AS n_edges FROM m GROUP BY t""")
def synthetic_density(spark: SparkSession, d: str) -> DataFrame:
    """Every event is a passage that lasts four days."""
    passages = load(spark, d, "events").select(F.col("event_id").alias("x"), tick(F.col("ts"), "day", adapters.ACTIVITY_ORIGIN).alias("t"))
    return synth.density(synth.traffic_of(passages, 1000, DAYS, persistence=4))


# -- packing -----------------------------------------------------------------------------------------
@query(f"""WITH {SHIP}, x AS (SELECT DISTINCT s, ty, t FROM ship), i AS (SELECT *, t - row_number() OVER (PARTITION BY s, ty ORDER BY t) AS g FROM x)
    SELECT s, ty, CAST(min(t) AS INTEGER) AS t_from, CAST(max(t) AS INTEGER) AS t_to FROM i GROUP BY s, ty, g""")
def pack_runs(spark: SparkSession, d: str) -> DataFrame:
    g = adapters.shipping(spark, d).edges.select(node_key(F.col("src")).alias("s"), F.expr("substring(dst_label, 6)").alias("ty"), "t")
    return packing.to_runs(g)


@query(f"""WITH {SHIP}, x AS (SELECT DISTINCT s, ty, t FROM ship)
    SELECT s, ty, CAST((t - 1) // 64 AS INTEGER) AS w, CAST(count(*) AS INTEGER) AS ticks FROM x GROUP BY ALL""")
def pack_words_popcount(spark: SparkSession, d: str) -> DataFrame:
    g = adapters.shipping(spark, d).edges.select(node_key(F.col("src")).alias("s"), F.expr("substring(dst_label, 6)").alias("ty"), "t")
    return packing.to_words(g).select("s", "ty", "w", F.bit_count("bits").alias("ticks"))


@query(f"WITH {SHIP} SELECT DISTINCT s, ty, t FROM ship")
def unpack_roundtrip(spark: SparkSession, d: str) -> DataFrame:
    g = adapters.shipping(spark, d).edges.select(node_key(F.col("src")).alias("s"), F.expr("substring(dst_label, 6)").alias("ty"), "t")
    back = packing.from_words(packing.to_words(packing.from_runs(packing.to_runs(g))))
    return back.select("s", "ty", "t")


# -- matching ----------------------------------------------------------------------------------------
STAR_SQL = f"WITH {EV} SELECT DISTINCT 'p' AS pattern_id, a.u AS node, a.t FROM ev a JOIN ev b ON a.u = b.u AND a.t = b.t WHERE a.e = 'view' AND b.e = 'purchase'"
CO_SQL = f"WITH {EV} SELECT DISTINCT 'p' AS pattern_id, a.u AS node, a.t FROM ev a JOIN ev b ON a.k = b.k AND a.t = b.t WHERE a.e = 'view' AND b.e = 'purchase'"


@query(f"WITH {EV} SELECT DISTINCT e AS pattern_id, u AS node, t FROM ev")
def focus_occ_single(spark: SparkSession, d: str) -> DataFrame:
    return named(matching.focus_occurrences(adapters.activity(spark, d), {e: single(e) for e in TYPES}))


@query(STAR_SQL)
def focus_occ_star(spark: SparkSession, d: str) -> DataFrame:
    return named(matching.focus_occurrences(adapters.activity(spark, d), {"p": star("view", "purchase")}))


@query(CO_SQL)
def focus_occ_coitem(spark: SparkSession, d: str) -> DataFrame:
    return named(matching.focus_occurrences(adapters.activity(spark, d), {"p": CO_ITEM}))


@query(f"""WITH {EV} SELECT DISTINCT 'p' AS pattern_id, a.u AS node, a.t FROM ev a JOIN ev b ON a.k = b.k AND a.t = b.t JOIN ev c ON c.u = b.u AND c.t = b.t
    WHERE a.e = 'view' AND b.e = 'purchase' AND c.e = 'signup'""")
def focus_occ_path(spark: SparkSession, d: str) -> DataFrame:
    p = Pattern.parse("(*u:user)-[view]->(k:item), (w:user)-[purchase]->(k), (w)-[signup]->(j:item)")
    return named(matching.focus_occurrences(adapters.activity(spark, d), {"p": p}))


@query(f"""WITH {EV} SELECT DISTINCT 'p' AS pattern_id, u AS node, t FROM ev JOIN customer ON u = c_custkey JOIN nation ON c_nationkey = n_nationkey
    JOIN region ON n_regionkey = r_regionkey WHERE e = 'view' AND r_name = 'ASIA'""")
def focus_occ_static(spark: SparkSession, d: str) -> DataFrame:
    p = Pattern.parse("(*u:user)-[view]->(i:item), (u)-[lives_in]->(n:nation), (n)-[in_region]->(r:region:ASIA)")
    return named(matching.focus_occurrences(adapters.activity(spark, d, places=True), {"p": p}, encoding="words"))


def _cycle_sql(rounds: int) -> str:
    """Semi-join rounds of customer -> order <- supplier with both in one nation, per quarter."""
    parts = ["""c0 AS (SELECT DISTINCT o_custkey AS c, o_orderkey AS o, CAST((year(o_orderdate) - 1995) * 4 + quarter(o_orderdate) AS INTEGER) AS t FROM orders WHERE o_orderstatus = 'F')""",
             """s0 AS (SELECT DISTINCT l_suppkey AS s, o_orderkey AS o, CAST((year(o_orderdate) - 1995) * 4 + quarter(o_orderdate) AS INTEGER) AS t FROM orders JOIN lineitem ON l_orderkey = o_orderkey)"""]
    for i in range(rounds):
        parts += [
            f"a{i} AS (SELECT DISTINCT c_nationkey AS n, t FROM c{i} JOIN customer ON c = c_custkey INTERSECT SELECT DISTINCT s_nationkey, t FROM s{i} JOIN supplier ON s = s_suppkey)",
            f"b{i} AS (SELECT DISTINCT o, t FROM c{i} INTERSECT SELECT DISTINCT o, t FROM s{i})",
            f"c{i + 1} AS (SELECT c{i}.* FROM c{i} JOIN customer ON c = c_custkey SEMI JOIN a{i} ON a{i}.n = c_nationkey AND a{i}.t = c{i}.t SEMI JOIN b{i} ON b{i}.o = c{i}.o AND b{i}.t = c{i}.t)",
            f"s{i + 1} AS (SELECT s{i}.* FROM s{i} JOIN supplier ON s = s_suppkey SEMI JOIN a{i} ON a{i}.n = s_nationkey AND a{i}.t = s{i}.t SEMI JOIN b{i} ON b{i}.o = s{i}.o AND b{i}.t = s{i}.t)",
        ]
    return "WITH " + ", ".join(parts) + f" SELECT DISTINCT 'p' AS pattern_id, c AS node, t FROM c{rounds}"


CYCLE = Pattern.parse("(*c:customer)-[place:F]->(o:order), (s:supplier)-[fills]->(o), (c)-[lives_in]->(n:nation), (s)-[based_in]->(n)")


@query(_cycle_sql(8))
def focus_occ_cycle(spark: SparkSession, d: str) -> DataFrame:
    return named(matching.focus_occurrences(adapters.trade(spark, d, fills=True, places=True), {"p": CYCLE}, encoding="words"))


@query(f"""WITH {EV} SELECT DISTINCT 0 AS edge_ix, a.u AS src, CAST(a.k AS BIGINT) AS dst, a.t FROM ev a JOIN ev b ON a.k = b.k AND a.t = b.t WHERE a.e = 'view' AND b.e = 'purchase'
    UNION ALL SELECT DISTINCT 1, b.u, CAST(b.k AS BIGINT), b.t FROM ev a JOIN ev b ON a.k = b.k AND a.t = b.t WHERE a.e = 'view' AND b.e = 'purchase'""")
def edge_matches(spark: SparkSession, d: str) -> DataFrame:
    found = matching.match(adapters.activity(spark, d), {"p": CO_ITEM})
    return found.select("edge_ix", node_key(F.col("src")).alias("src"), node_key(F.col("dst")).alias("dst"), "t")


@query(f"WITH {EV}, x AS ({CO_SQL[CO_SQL.index('SELECT DISTINCT', len(EV)):]}) SELECT DISTINCT pattern_id, t FROM x")
def event_occurs_at(spark: SparkSession, d: str) -> DataFrame:
    return occurrence.occurs_at(matching.focus_occurrences(adapters.activity(spark, d), {"p": CO_ITEM}))


@query(STAR_SQL)
def match_isolated(spark: SparkSession, d: str) -> DataFrame:
    return named(matching.match_isolated(adapters.activity(spark, d), {"p": star("view", "purchase")}))


@query(STAR_SQL)
def match_words(spark: SparkSession, d: str) -> DataFrame:
    return named(matching.focus_occurrences(adapters.activity(spark, d), {"p": star("view", "purchase")}, encoding="words", trees=False))


@query(STAR_SQL)
def match_runs(spark: SparkSession, d: str) -> DataFrame:
    return named(matching.focus_occurrences(adapters.activity(spark, d), {"p": star("view", "purchase")}, encoding="runs"))


def _semantics(spark: SparkSession, d: str, kind: str) -> DataFrame:
    g, p = adapters.activity(spark, d), {"p": CO_ITEM}
    other = matching.match_isomorphic(g, p) if kind == "iso" else matching.focus_occurrences(g, p, semantics=kind)
    dual = matching.focus_occurrences(g, p)
    rows = dual.select(F.lit("dual").alias("semantics"), "node", "t").unionByName(other.select(F.lit(kind).alias("semantics"), "node", "t"))
    return rows.groupBy("semantics").agg(F.count("*").alias("n"))


def _semantics_sql(kind: str, select: str) -> str:
    return f"""WITH {EV}, dual AS (SELECT DISTINCT a.u, a.t FROM ev a JOIN ev b ON a.k = b.k AND a.t = b.t WHERE a.e = 'view' AND b.e = 'purchase'), other AS ({select})
        SELECT 'dual' AS semantics, CAST(count(*) AS BIGINT) AS n FROM dual UNION ALL SELECT '{kind}', CAST(count(*) AS BIGINT) FROM other"""


@query(_semantics_sql("iso", "SELECT DISTINCT a.u, a.t FROM ev a JOIN ev b ON a.k = b.k AND a.t = b.t AND a.u <> b.u WHERE a.e = 'view' AND b.e = 'purchase'"))
def iso_vs_dual(spark: SparkSession, d: str) -> DataFrame:
    return _semantics(spark, d, "iso")


@query(_semantics_sql("chain", "SELECT DISTINCT u, t FROM ev WHERE e = 'view' AND t IN (SELECT t FROM ev WHERE e = 'purchase')"))
def chain_vs_dual(spark: SparkSession, d: str) -> DataFrame:
    return _semantics(spark, d, "chain")


@query(_semantics_sql("definition", "SELECT DISTINCT a.u, a.t FROM ev a JOIN ev b ON a.k = b.k AND a.t = b.t WHERE a.e = 'view' AND b.e = 'purchase'"))
def definition_vs_dual(spark: SparkSession, d: str) -> DataFrame:
    return _semantics(spark, d, "definition")


@query(CO_SQL)
def match_neighbourhood(spark: SparkSession, d: str) -> DataFrame:
    """The co-item pattern at all users, matched on what lies within two steps of them."""
    g = adapters.activity(spark, d)
    return named(matching.focus_occurrences(neighbourhood.around(g, g.candidates_of("user"), 2), {"p": CO_ITEM}, focus=g.candidates_of("user")))


# Another user clicks on what the focus views and on what it purchases: a cycle of four edges.
SQUARE = Pattern.parse("(*u:user)-[view]->(i:item), (u)-[purchase]->(j:item), (w:user)-[click]->(i), (w)-[click]->(j)")


def _square_sql(rounds: int) -> str:
    """Semi-join rounds of the square at the users of one segment, restricted before the first round."""
    focus = "u IN (SELECT c_custkey FROM customer WHERE c_mktsegment = 'BUILDING')"
    parts = [f"v0 AS (SELECT u, k, t FROM ev WHERE e = 'view' AND {focus}), p0 AS (SELECT u, k, t FROM ev WHERE e = 'purchase' AND {focus}), a0 AS (SELECT u, k, t FROM ev WHERE e = 'click'), b0 AS (SELECT * FROM a0)"]
    beside = {"v": ("p", "a"), "p": ("v", "b"), "a": ("b", "v"), "b": ("a", "p")}  # the edge at the same user, at the same item
    for i in range(rounds):
        parts += [f"{x}{i + 1} AS (SELECT x.* FROM {x}{i} x SEMI JOIN {m}{i} y ON x.u = y.u AND x.t = y.t SEMI JOIN {n}{i} z ON x.k = z.k AND x.t = z.t)" for x, (m, n) in beside.items()]
    return f"WITH {EV}, " + ", ".join(parts) + f" SELECT DISTINCT 'p' AS pattern_id, u AS node, t FROM v{rounds}"


def _segment(spark: SparkSession, d: str) -> DataFrame:
    people = load(spark, d, "customer").where("c_mktsegment = 'BUILDING'")
    return people.select((F.lit(adapters.USER * (1 << 48)) + F.col("c_custkey")).alias("node"))


@query(_square_sql(7))
def match_focus_cycle(spark: SparkSession, d: str) -> DataFrame:
    return named(matching.focus_occurrences(adapters.activity(spark, d), {"p": SQUARE}, focus=_segment(spark, d)))


@query(_square_sql(7))
def match_isolated_focus_cycle(spark: SparkSession, d: str) -> DataFrame:
    return named(matching.match_isolated(adapters.activity(spark, d), {"p": SQUARE}, focus=_segment(spark, d)))


STATIC_STEP = 400


@query(f"""WITH {EV} SELECT DISTINCT 'p' AS pattern_id, u AS node, CAST(t * {STATIC_STEP} AS INTEGER) AS t FROM ev JOIN customer ON u = c_custkey JOIN nation ON c_nationkey = n_nationkey
    JOIN region ON n_regionkey = r_regionkey WHERE e = 'view' AND r_name = 'ASIA'""")
def static_long_horizon(spark: SparkSession, d: str) -> DataFrame:
    """Static edges over twelve thousand ticks get the ticks of what they touch."""
    g = adapters.activity(spark, d, places=True)
    long = TemporalGraph(g.edges.withColumn("t", (F.col("t") * STATIC_STEP).cast("int")), Horizon(DAYS * STATIC_STEP, "step"), g.static)
    p = Pattern.parse("(*u:user)-[view]->(i:item), (u)-[lives_in]->(n:nation), (n)-[in_region]->(r:region:ASIA)")
    return named(matching.focus_occurrences(long, {"p": p}))


# -- measures ----------------------------------------------------------------------------------------
@query(f"WITH {EV}, o AS (SELECT DISTINCT e, u, t FROM ev) SELECT e AS pattern_id, CAST(count(*) AS BIGINT) AS n_occ, round(count(*) / {USERS_DAYS}, 6) AS supp FROM o GROUP BY e")
def event_support(spark: SparkSession, d: str) -> DataFrame:
    occ = matching.focus_occurrences(adapters.activity(spark, d), {e: single(e) for e in TYPES})
    return measures.event_support(occ, users(spark, d), DAYS).select("pattern_id", "n_occ", *six("supp"))


@query("SELECT CAST(count(DISTINCT user_id) AS BIGINT) AS n FROM events")
def n_candidates(spark: SparkSession, d: str) -> DataFrame:
    return adapters.activity(spark, d).candidates_of("user").agg(F.count("*").alias("n"))


def _view_purchase(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    occ = matching.focus_occurrences(adapters.activity(spark, d), {e: single(e) for e in ("view", "purchase")})
    return occ, rules_of(spark, ("view", "purchase", 5))


ALL_WINDOWS = f"{EV}, v AS (SELECT DISTINCT u, t FROM ev WHERE e = 'view'), p AS (SELECT DISTINCT u, t FROM ev WHERE e = 'purchase'), a AS (SELECT v.u AS node, v.t AS t1, p.t AS t2 FROM v JOIN p ON v.u = p.u AND p.t BETWEEN v.t AND v.t + 5)"
MINIMAL_SQL = f"WITH {ALL_WINDOWS} SELECT * FROM a WHERE NOT EXISTS (SELECT 1 FROM a b WHERE b.node = a.node AND b.t1 >= a.t1 AND b.t2 <= a.t2 AND (b.t1 <> a.t1 OR b.t2 <> a.t2))"


@query(f"WITH {ALL_WINDOWS} SELECT * FROM a")
def all_occurrences(spark: SparkSession, d: str) -> DataFrame:
    return occurrence.all_occurrences(*_view_purchase(spark, d)).select(node_key(F.col("node")).alias("node"), "t1", "t2")


@query(MINIMAL_SQL)
def minimal_occurrences(spark: SparkSession, d: str) -> DataFrame:
    return occurrence.minimal_occurrences(*_view_purchase(spark, d)).select(node_key(F.col("node")).alias("node"), "t1", "t2")


@query(MINIMAL_SQL)
def minimal_by_theta(spark: SparkSession, d: str) -> DataFrame:
    return baselines.minimal_by_theta(*_view_purchase(spark, d)).select(node_key(F.col("node")).alias("node"), "t1", "t2")


@query(f"WITH {ALL_WINDOWS}, x AS ({MINIMAL_SQL[MINIMAL_SQL.index('SELECT * FROM a WHERE'):]}) SELECT node, CAST(count(*) AS BIGINT) AS n_min FROM x GROUP BY node")
def minimal_from_arrays(spark: SparkSession, d: str) -> DataFrame:
    occ, _ = _view_purchase(spark, d)
    side = lambda e, name: relational.collect_ticks(occ.where(F.col("pattern_id") == e)).select("node", F.col("ticks").alias(name))
    rows = side("view", "lhs").join(side("purchase", "rhs"), "node").withColumn("delta", F.lit(5))
    return occurrence.minimal_from_arrays(rows).where("n_min > 0").select(node_key(F.col("node")).alias("node"), "n_min")


@query(windows_sql(EV, "SELECT u AS node, t FROM ev WHERE e = 'click'", "SELECT u AS node, t FROM ev WHERE e = 'signup'", 5, USERS_DAYS))
def rule_support_conf(spark: SparkSession, d: str) -> DataFrame:
    return one_rule(adapters.activity(spark, d), single("click"), single("signup"), 5, users(spark, d))


PAIRS_END = f"SELECT lhs_id, rhs_id, delta, n_min, n_lhs, round(n_min / {USERS_DAYS}, 6) AS supp, round(n_min / n_lhs, 6) AS conf FROM m"


def _pair_measures(spark: SparkSession, d: str, rules: DataFrame, graph: TemporalGraph | None = None, n: int | None = None) -> DataFrame:
    g = graph or adapters.activity(spark, d)
    occ = matching.focus_occurrences(g, {e: single(e) for e in TYPES})
    return measures.rule_measures(occ, rules, n or users(spark, d), g.horizon.T)


@query(pairs_sql(EV, "5", PAIRS_END))
def pair_rule_matrix(spark: SparkSession, d: str) -> DataFrame:
    return _pair_measures(spark, d, all_pairs(spark, 5)).select("lhs_id", "rhs_id", "delta", "n_min", "n_lhs", *six("supp", "conf"))


@query(pairs_sql(EV, "0, 1, 3, 7, 30, 100", "SELECT delta, n_min, n_lhs FROM m WHERE lhs_id = 'click' AND rhs_id = 'signup'"))
def delta_sweep(spark: SparkSession, d: str) -> DataFrame:
    g = adapters.activity(spark, d)
    occ = matching.focus_occurrences(g, {e: single(e) for e in ("click", "signup")}).persist()
    out = None
    for delta in (0, 1, 3, 7, 30, 100):
        part = measures.rule_measures(occ, rules_of(spark, ("click", "signup", delta)), 1, g.horizon.T).select("delta", "n_min", "n_lhs")
        out = part if out is None else out.unionByName(part)
    return out


@query(pairs_sql(EV, "0", PAIRS_END))
def graph_assoc_rule_delta0(spark: SparkSession, d: str) -> DataFrame:
    return _pair_measures(spark, d, all_pairs(spark, 0)).select("lhs_id", "rhs_id", "delta", "n_min", "n_lhs", *six("supp", "conf"))


@query(f"""WITH {EV}, o AS (SELECT DISTINCT e, u, t FROM ev), c AS (SELECT e, u, count(*) AS n FROM o GROUP BY ALL)
    SELECT a.e AS lhs_id, b.e AS rhs_id, CAST(sum(least(a.n, b.n)) AS BIGINT) AS most FROM c a JOIN c b ON a.u = b.u AND a.e <> b.e GROUP BY ALL""")
def upper_bound(spark: SparkSession, d: str) -> DataFrame:
    occ = matching.focus_occurrences(adapters.activity(spark, d), {e: single(e) for e in TYPES})
    return measures.upper_bound(occ, all_pairs(spark, 5))


@query(f"""WITH {EV}, o AS (SELECT DISTINCT e, u AS n, t FROM ev), i AS (SELECT DISTINCT e, k AS n, t FROM ev),
    s AS (SELECT 'u' AS f, n, t, CASE e WHEN 'click' THEN 0 ELSE 1 END AS side FROM o WHERE e IN ('click', 'signup') UNION ALL SELECT 'i', n, t, CASE e WHEN 'click' THEN 0 ELSE 1 END FROM i WHERE e IN ('click', 'signup')),
    w AS (SELECT *, lag(t) OVER x AS bt, lag(side) OVER x AS bs FROM s WINDOW x AS (PARTITION BY f, n ORDER BY t, side)),
    m AS (SELECT sum(CASE WHEN side = 1 AND bs = 0 AND t - bt <= 2 THEN CASE f WHEN 'u' THEN 1.0 ELSE 0.5 END ELSE 0 END) AS n, sum(CASE WHEN side = 0 THEN CASE f WHEN 'u' THEN 1.0 ELSE 0.5 END ELSE 0 END) AS l FROM w)
    SELECT CAST(n AS DOUBLE) AS n_weighted, round(CAST(n AS DOUBLE) / (((SELECT count(DISTINCT u) FROM ev) + 0.5 * (SELECT count(DISTINCT k) FROM ev)) * {DAYS}), 6) AS supp, round(CAST(n AS DOUBLE) / CAST(l AS DOUBLE), 6) AS conf FROM m""")
def multi_focus_support(spark: SparkSession, d: str) -> DataFrame:
    g = adapters.activity(spark, d)
    by_user = matching.focus_occurrences(g, {e: single(e) for e in ("click", "signup")})
    by_item = matching.focus_occurrences(g, {e: Pattern.parse(f"(u:user)-[{e}]->(*i:item)") for e in ("click", "signup")})
    rules = rules_of(spark, ("click", "signup", 2)).withColumn("rule_id", F.lit("r"))
    n_items = g.candidates_of("item").count()
    out = measures.multi_focus_support([(by_user, rules, 1.0, users(spark, d)), (by_item, rules, 0.5, n_items)], DAYS)
    return out.select("n_weighted", *six("supp", "conf"))


# -- rules of the workloads --------------------------------------------------------------------------
def _orders_sql(tick: str) -> str:
    return f"o AS (SELECT DISTINCT o_custkey AS node, o_orderstatus AS st, CAST({tick} AS INTEGER) AS t FROM orders)"


def _status(st: str) -> Pattern:
    return Pattern.parse(f"(*c:customer)-[place:{st}]->(o:order)")


@query(windows_sql(_orders_sql("(year(o_orderdate) - 1995) * 4 + quarter(o_orderdate)"), "SELECT node, t FROM o WHERE st = 'F'", "SELECT node, t FROM o WHERE st = 'O'", 5, "((SELECT count(*) FROM customer) * 27.0)"))
def trade_rule_quarter(spark: SparkSession, d: str) -> DataFrame:
    return one_rule(adapters.trade(spark, d), _status("F"), _status("O"), 5, load(spark, d, "customer").count())


@query(windows_sql(_orders_sql("date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) + 1"), "SELECT node, t FROM o WHERE st = 'F'", "SELECT node, t FROM o WHERE st = 'O'", 1500, "((SELECT count(*) FROM customer) * 2405.0)"))
def case_shift_rule(spark: SparkSession, d: str) -> DataFrame:
    return one_rule(adapters.trade(spark, d, "day"), _status("F"), _status("O"), 1500, load(spark, d, "customer").count())


def _ships(*types: str) -> Pattern:
    return Pattern.parse(", ".join(f"(*s:supplier)-[ship]->(p{i}:part:{t})" for i, t in enumerate(types)))


@query(windows_sql(SHIP, "SELECT a.s AS node, a.t FROM ship a JOIN ship b ON a.s = b.s AND a.t = b.t WHERE a.ty = 'STANDARD' AND b.ty = 'PROMO'", "SELECT s AS node, t FROM ship WHERE ty = 'LARGE'", 5, "((SELECT count(*) FROM supplier) * 83.0)"))
def case_trend_rule(spark: SparkSession, d: str) -> DataFrame:
    return one_rule(adapters.shipping(spark, d), _ships("STANDARD", "PROMO"), _ships("LARGE"), 5, load(spark, d, "supplier").count())


@query(windows_sql(EH, "SELECT k AS node, t FROM ev WHERE e = 'error'", "SELECT k AS node, t FROM ev WHERE e = 'purchase'", 2, "((SELECT count(DISTINCT k) FROM ev) * 720.0)"))
def attack_rule(spark: SparkSession, d: str) -> DataFrame:
    g = adapters.activity(spark, d, "hour")
    return one_rule(g, Pattern.parse("(u:user)-[error]->(*i:item)"), Pattern.parse("(u:user)-[purchase]->(*i:item)"), 2, g.candidates_of("item").count())


@query(windows_sql(f"{EH}, x AS (SELECT ev.*, c_mktsegment AS seg FROM ev JOIN customer ON u = c_custkey)",
    "SELECT a.k AS node, a.t FROM x a JOIN x b ON a.k = b.k AND a.t = b.t WHERE a.e = 'error' AND b.e = 'error' AND a.seg = 'BUILDING' AND b.seg = 'MACHINERY'", "SELECT k AS node, t FROM x WHERE e = 'purchase' AND seg = 'BUILDING'", 48, "((SELECT count(DISTINCT k) FROM x) * 720.0)"))
def attack_rule_two_sources(spark: SparkSession, d: str) -> DataFrame:
    """Errors from users of two segments on one item: sources that do not fold onto each other."""
    g = adapters.activity(spark, d, "hour", segments=True)
    lhs = Pattern.parse("(u:user:BUILDING)-[error]->(*i:item), (w:user:MACHINERY)-[error]->(i)")
    return one_rule(g, lhs, Pattern.parse("(u:user:BUILDING)-[purchase]->(*i:item)"), 48, g.candidates_of("item").count())


@query(windows_sql(EV, "SELECT a.u AS node, a.t FROM ev a JOIN ev b ON a.k = b.k AND a.t = b.t WHERE a.e = 'view' AND b.e = 'purchase'", "SELECT u AS node, t FROM ev WHERE e = 'signup'", 2, USERS_DAYS))
def social_rule(spark: SparkSession, d: str) -> DataFrame:
    return one_rule(adapters.activity(spark, d), CO_ITEM, single("signup"), 2, users(spark, d))


@query(windows_sql(EV, "SELECT a.u AS node, a.t FROM ev a JOIN ev b ON a.u = b.u AND a.t = b.t WHERE a.e = 'view' AND b.e = 'purchase'", "SELECT u AS node, t FROM ev WHERE e = 'click'", 5, USERS_DAYS))
def activity_rule(spark: SparkSession, d: str) -> DataFrame:
    return one_rule(adapters.activity(spark, d), star("view", "purchase"), single("click"), 5, users(spark, d))


@query(windows_sql(f"{EH}, m AS (SELECT DISTINCT a.u, b.u AS v, a.t FROM ev a JOIN ev b ON a.k = b.k AND a.t = b.t AND a.u <> b.u)",
    "SELECT u AS node, t FROM m", "SELECT u AS node, t FROM ev WHERE e = 'signup'", 24, "((SELECT count(DISTINCT u) FROM ev) * 720.0)"))
def contact_rule(spark: SparkSession, d: str) -> DataFrame:
    """Two users touch one item in an hour; one of them signs up within a day."""
    g = adapters.activity(spark, d, "hour")
    both = g.with_edges(g.edges.unionByName(adapters.contacts(g)))
    return one_rule(both, Pattern.parse("(*u:user)-[meets]->(w:user)"), single("signup"), 24, users(spark, d))


@query(windows_sql("c AS (SELECT DISTINCT conv_id, role, turn + 1 AS t FROM conversations WHERE role IS NOT NULL AND conv_id IS NOT NULL)", "SELECT conv_id AS node, t FROM c WHERE role = 'user'", "SELECT conv_id AS node, t FROM c WHERE role = 'assistant'", 1, "((SELECT count(DISTINCT conv_id) FROM c) * 8.0)"))
def conversation_rule(spark: SparkSession, d: str) -> DataFrame:
    g = adapters.turns(spark, d)
    p = lambda r: Pattern.parse(f"(*c:conversation)-[{r}]->(r:role)")
    return one_rule(g, p("user"), p("assistant"), 1, g.candidates_of("conversation").count())


@query(windows_sql(EV, "SELECT a.u AS node, a.t FROM ev a JOIN ev b ON a.k = b.k AND a.t = b.t WHERE a.e = 'view' AND b.e = 'purchase'", "SELECT u AS node, t FROM ev WHERE e = 'purchase'", 5, USERS_DAYS))
def evolution_rule(spark: SparkSession, d: str) -> DataFrame:
    """The consequent is one edge between variables of the antecedent."""
    return one_rule(adapters.activity(spark, d), CO_ITEM, single("purchase"), 5, users(spark, d))


@query(f"""WITH {EV}, o AS (SELECT DISTINCT e, u, t FROM ev), c AS (SELECT e, count(*) AS n FROM o GROUP BY e)
    SELECT a.e AS lhs_id, b.e AS rhs_id, CAST(count(*) AS BIGINT) AS n_both, CAST(any_value(c.n) AS BIGINT) AS n_lhs, round(count(*) / {USERS_DAYS}, 6) AS supp, round(count(*) / any_value(c.n), 6) AS conf
    FROM o a JOIN o b ON a.u = b.u AND a.t = b.t AND a.e <> b.e JOIN c ON c.e = a.e GROUP BY a.e, b.e""")
def itemset_rule(spark: SparkSession, d: str) -> DataFrame:
    occ = matching.focus_occurrences(adapters.activity(spark, d), {e: single(e) for e in TYPES})
    return baselines.itemset_rules(occ, users(spark, d), DAYS).select("lhs_id", "rhs_id", "n_both", "n_lhs", *six("supp", "conf"))


# -- mining ------------------------------------------------------------------------------------------
def _problem(spark: SparkSession, d: str, **options) -> miner.Problem:
    base = {"label": "user", "delta": 5, "b": 1, "sigma": 0.09, "theta": 0.6, "n_candidates": users(spark, d)}
    return miner.Problem(adapters.activity(spark, d), **(base | options))


def _mined(spark: SparkSession, out: miner.Outcome) -> DataFrame:
    return out.to_frame(spark).select("lhs_id", "rhs_id", "n_min", "n_lhs", *six("supp", "conf"))


CODE = "'(*v0:user)-[' || {} || ']->(v1:item)'"
MINE_B1 = pairs_sql(EV, "5", f"SELECT {CODE.format('lhs_id')} AS lhs_id, {CODE.format('rhs_id')} AS rhs_id, n_min, n_lhs, round(n_min / {USERS_DAYS}, 6) AS supp, round(n_min / n_lhs, 6) AS conf FROM m WHERE n_min / {USERS_DAYS} >= 0.09 AND n_min / n_lhs >= 0.6")


@query(MINE_B1)
def mine_b1(spark: SparkSession, d: str) -> DataFrame:
    return _mined(spark, miner.mine(_problem(spark, d)))


@query(MINE_B1)
def mine_unpruned_b1(spark: SparkSession, d: str) -> DataFrame:
    return _mined(spark, baselines.mine_unpruned(_problem(spark, d)))


@query(MINE_B1)
def mine_pairwise_b1(spark: SparkSession, d: str) -> DataFrame:
    return _mined(spark, baselines.mine_then_pair(_problem(spark, d)))


@query(MINE_B1)
def mine_isolated_b1(spark: SparkSession, d: str) -> DataFrame:
    return _mined(spark, baselines.mine_isolated(_problem(spark, d)))


STAR_MINE = f"""WITH {EV}, o AS (SELECT DISTINCT e, u, t FROM ev), ty AS (SELECT e, CAST(row_number() OVER (ORDER BY e) - 1 AS INTEGER) AS i FROM (SELECT DISTINCT e FROM o)),
    p AS (SELECT 1 << i AS m, '(*v0:user)-[' || e || ']->(v1:item)' AS code FROM ty
          UNION ALL SELECT (1 << a.i) | (1 << b.i), '(*v0:user)-[' || a.e || ']->(v1:item), (*v0:user)-[' || b.e || ']->(v2:item)' FROM ty a JOIN ty b ON a.i < b.i),
    oc AS (SELECT 1 << i AS m, u, t FROM o JOIN ty USING (e)
          UNION ALL SELECT (1 << x.i) | (1 << y.i), a.u, a.t FROM o a JOIN o b ON a.u = b.u AND a.t = b.t JOIN ty x ON x.e = a.e JOIN ty y ON y.e = b.e WHERE x.i < y.i),
    r AS (SELECT a.m AS l, b.m AS r FROM p a, p b WHERE (b.m & ~a.m) <> 0),
    s AS (SELECT l, r, u, t, 0 AS side FROM oc JOIN r ON m = l UNION ALL SELECT l, r, u, t, 1 FROM oc JOIN r ON m = r),
    w AS (SELECT *, lag(t) OVER x AS bt, lag(side) OVER x AS bs FROM s WINDOW x AS (PARTITION BY l, r, u ORDER BY t, side)),
    m AS (SELECT l, r, CAST(count(*) FILTER (side = 1 AND bs = 0 AND t - bt <= 5) AS BIGINT) AS n_min, CAST(count(*) FILTER (side = 0) AS BIGINT) AS n_lhs FROM w GROUP BY l, r),
    q AS (SELECT * FROM m WHERE n_min > 0 AND n_min / {USERS_DAYS} >= 0.03 AND n_min / n_lhs >= 0.6),
    x AS (SELECT * FROM q WHERE NOT EXISTS (SELECT 1 FROM q z WHERE (q.l & ~z.l) = 0 AND (q.r & ~z.r) = 0 AND (q.l <> z.l OR q.r <> z.r)))
    SELECT a.code AS lhs_id, b.code AS rhs_id, n_min, n_lhs, round(n_min / {USERS_DAYS}, 6) AS supp, round(n_min / n_lhs, 6) AS conf FROM x JOIN p a ON a.m = x.l JOIN p b ON b.m = x.r"""


@query(STAR_MINE)
def mine_star_b2(spark: SparkSession, d: str) -> DataFrame:
    return _mined(spark, miner.mine(_problem(spark, d, b=2, sigma=0.03, rule_class="itemset")))


@query(f"""WITH {SHIP}, o AS (SELECT DISTINCT s, ty, t FROM ship), p AS (SELECT a.ty AS l, b.ty AS r FROM (SELECT DISTINCT ty FROM o) a, (SELECT DISTINCT ty FROM o) b WHERE a.ty <> b.ty),
    s2 AS (SELECT l, r, s, t, 0 AS side FROM o JOIN p ON ty = l UNION ALL SELECT l, r, s, t, 1 FROM o JOIN p ON ty = r),
    w AS (SELECT *, lag(t) OVER x AS bt, lag(side) OVER x AS bs FROM s2 WINDOW x AS (PARTITION BY l, r, s ORDER BY t, side)),
    m AS (SELECT l, r, CAST(count(*) FILTER (side = 1 AND bs = 0 AND t - bt <= 5) AS BIGINT) AS n_min, CAST(count(*) FILTER (side = 0) AS BIGINT) AS n_lhs FROM w GROUP BY l, r)
    SELECT '(*v0:supplier)-[ship]->(v1:part:' || l || ')' AS lhs_id, '(*v0:supplier)-[ship]->(v1:part:' || r || ')' AS rhs_id, n_min, n_lhs, round(n_min / ((SELECT count(*) FROM supplier) * 83.0), 6) AS supp, round(n_min / n_lhs, 6) AS conf
    FROM m WHERE n_min / ((SELECT count(*) FROM supplier) * 83.0) >= 0.4 AND n_min / n_lhs >= 0.75""")
def mine_ship_b1(spark: SparkSession, d: str) -> DataFrame:
    g = adapters.shipping(spark, d)
    return _mined(spark, miner.mine(miner.Problem(g, "supplier", 5, 1, 0.4, 0.75, n_candidates=load(spark, d, "supplier").count())))


def _all_rules(spark: SparkSession, d: str) -> DataFrame:
    return _pair_measures(spark, d, all_pairs(spark, 5))


STAR_Q = STAR_MINE[: STAR_MINE.index("x AS (SELECT * FROM q")]


@query(STAR_Q + "x AS (SELECT * FROM q WHERE NOT EXISTS (SELECT 1 FROM q z WHERE (q.l & ~z.l) = 0 AND (q.r & ~z.r) = 0 AND (q.l <> z.l OR q.r <> z.r))) SELECT a.code AS lhs_id, b.code AS rhs_id FROM x JOIN p a ON a.m = x.l JOIN p b ON b.m = x.r")
def maximal_rules(spark: SparkSession, d: str) -> DataFrame:
    """Maximality as an anti join over the rule table and the patterns' refinement pairs."""
    from itertools import combinations, product

    from eventrules.plans.pattern import is_trivial, refines

    stars = [star(*t).canonical for n in (1, 2) for t in combinations(TYPES, n)]
    occ = matching.focus_occurrences(adapters.activity(spark, d), matching.by_code(stars))
    rules = rules_of(spark, *[(a.code, b.code, 5) for a, b in product(stars, stars) if not is_trivial(a, b)])
    passed = relational.threshold(measures.rule_measures(occ, rules, users(spark, d), DAYS), 0.03, 0.6)
    pairs = spark.createDataFrame([(a.code, b.code) for a, b in product(stars, stars) if refines(a, b)], "small_id string, large_id string")
    return maximal.drop_dominated(passed, pairs).select("lhs_id", "rhs_id")


@query(pairs_sql(EV, "5", f"SELECT lhs_id, rhs_id, round(n_min / n_lhs, 6) AS conf FROM (SELECT *, n_min / n_lhs AS c, n_min / {USERS_DAYS} AS s FROM m) ORDER BY c DESC, s DESC, lhs_id, rhs_id LIMIT 5"))
def top_rules(spark: SparkSession, d: str) -> DataFrame:
    return maximal.top_rules(_all_rules(spark, d), k=5).select("lhs_id", "rhs_id", *six("conf"))


@query(f"WITH {ALL_WINDOWS}, x AS ({MINIMAL_SQL[MINIMAL_SQL.index('SELECT * FROM a WHERE'):]}) SELECT node, CAST(count(*) AS BIGINT) AS n_windows, CAST(min(t1) AS INTEGER) AS first_t, CAST(max(t2) AS INTEGER) AS last_t, c_mktsegment AS segment FROM x JOIN customer ON c_custkey = node GROUP BY node, c_mktsegment")
def rule_witnesses(spark: SparkSession, d: str) -> DataFrame:
    found = occurrence.witnesses(*_view_purchase(spark, d)).select(node_key(F.col("node")).alias("node"), "n_windows", "first_t", "last_t")
    return found.join(load(spark, d, "customer").select(F.col("c_custkey").alias("node"), F.col("c_mktsegment").alias("segment")), "node")


# -- anytime and prediction --------------------------------------------------------------------------
CURVE_THETA, CURVE_SIGMA, DAY_MS = 0.59, 0.001, 86_400_000
CURVE_SQL = f"""{EV}, o AS (SELECT DISTINCT e, u, t FROM ev), p AS (SELECT a.e AS x, b.e AS y FROM (SELECT DISTINCT e FROM o) a, (SELECT DISTINCT e FROM o) b WHERE a.e <> b.e),
    s AS (SELECT x, y, u, t, 0 AS side FROM o JOIN p ON e = x UNION ALL SELECT x, y, u, t, 1 FROM o JOIN p ON e = y),
    w AS (SELECT *, lag(t) OVER l AS bt, lag(side) OVER l AS bs FROM s WINDOW l AS (PARTITION BY x, y, u ORDER BY t, side)),
    m AS (SELECT x, y, t, count(*) FILTER (side = 1 AND bs = 0 AND t - bt <= 5) AS n_min, count(*) FILTER (side = 0) AS n_lhs FROM w GROUP BY x, y, t),
    c AS (SELECT x, y, t, sum(n_min) OVER l AS n_min, sum(n_lhs) OVER l AS n_lhs FROM m WINDOW l AS (PARTITION BY x, y ORDER BY t)),
    k AS (SELECT x, y, t, n_min > 0 AND n_lhs > 0 AND n_min / {USERS_DAYS} >= {CURVE_SIGMA} AND n_min / n_lhs >= {CURVE_THETA} AS known FROM c),
    f AS (SELECT x, y, arg_max(n_min, t) / arg_max(n_lhs, t) AS conf FROM c GROUP BY x, y),
    z AS (SELECT x, y, conf FROM f JOIN (SELECT x, y, arg_max(known, t) AS known FROM k GROUP BY x, y) USING (x, y) WHERE known),
    h AS (SELECT x, y, t, known, coalesce(lag(known) OVER (PARTITION BY x, y ORDER BY t), false) AS before FROM k),
    g AS (SELECT t, sum(CASE WHEN known THEN conf ELSE -conf END) AS s FROM h JOIN z USING (x, y) WHERE known <> before GROUP BY t),
    q AS (SELECT CAST(t AS BIGINT) * {DAY_MS} AS elapsed_ms, round(sum(s) OVER (ORDER BY t) / (SELECT sum(conf) FROM z), 6) AS quality FROM g)"""


def _curve(spark: SparkSession, d: str) -> DataFrame:
    """The curve of all pair rules, counted day by day over the events."""
    rules = all_pairs(spark, 5)
    log, final = anytime.replay(_occ(spark, d), rules, users(spark, d), DAYS, CURVE_SIGMA, CURVE_THETA, DAY_MS)
    return anytime.quality_curve(log, final)


@query(f"WITH {CURVE_SQL} SELECT * FROM q")
def anytime_quality(spark: SparkSession, d: str) -> DataFrame:
    return _curve(spark, d).select("elapsed_ms", *six("quality"))


@query(f"WITH {CURVE_SQL} SELECT min(elapsed_ms) AS elapsed_ms FROM q WHERE quality >= 0.7")
def time_to_quality(spark: SparkSession, d: str) -> DataFrame:
    return anytime.time_to_quality(_curve(spark, d).select("elapsed_ms", *six("quality")), 0.7)


@query("SELECT CAST(1.0 AS DOUBLE) AS final_quality, CAST(0 AS BIGINT) AS missing")
def anytime_of_a_run(spark: SparkSession, d: str) -> DataFrame:
    """The log of a real run: its curve ends at 1, and what it leaves are the rules of the answer."""
    out = miner.mine(_problem(spark, d))
    log, final = anytime.log_frame(spark, out), out.to_frame(spark)
    curve = anytime.quality_curve(log, final).agg(F.round(F.max_by("quality", "elapsed_ms"), 6).alias("final_quality"))
    standing = log.groupBy("lhs_id", "rhs_id").agg(F.sum(F.when(F.col("event") == "add", 1).otherwise(-1)).alias("n")).where("n = 1")
    return curve.crossJoin(final.join(standing, ["lhs_id", "rhs_id"], "left_anti").agg(F.count("*").alias("missing")))


PREDICT_SQL = pairs_sql(EV.replace("+ 1 AS INTEGER", "+ 1 - 22 AS INTEGER"), "5", "SELECT lhs_id, rhs_id, n_min, n_lhs, round(n_min / n_lhs, 6) AS conf FROM m", "WHERE t > 0")


@query(PREDICT_SQL)
def prediction_rate(spark: SparkSession, d: str) -> DataFrame:
    _, test = predict.split(adapters.activity(spark, d))
    rules = [(single(a), single(b), 5) for a in TYPES for b in TYPES if a != b]
    short = F.regexp_extract
    got = predict.prediction_rate(test, rules, users(spark, d))
    return got.select(short("lhs_id", r"\[(\w+)\]", 1).alias("lhs_id"), short("rhs_id", r"\[(\w+)\]", 1).alias("rhs_id"), "n_min", "n_lhs", *six("conf"))


@query(PREDICT_SQL.replace("SELECT lhs_id, rhs_id, n_min, n_lhs, round(n_min / n_lhs, 6) AS conf FROM m", "SELECT round(avg(n_min / n_lhs), 6) AS mean_rate, round(max(n_min / n_lhs), 6) AS best_rate, CAST(count(*) AS BIGINT) AS n_rules FROM m"))
def prediction_summary(spark: SparkSession, d: str) -> DataFrame:
    _, test = predict.split(adapters.activity(spark, d))
    rules = [(single(a), single(b), 5) for a in TYPES for b in TYPES if a != b]
    return predict.rate_summary(predict.prediction_rate(test, rules, users(spark, d))).select(*six("mean_rate", "best_rate"), "n_rules")


@query()
def prediction_of_mined_rules(spark: SparkSession, d: str) -> DataFrame:
    """Rules of the first three quarters of the ticks; the best tenth of them on the rest."""
    from dataclasses import replace

    problem = _problem(spark, d, theta=0.3)
    train, test = predict.split(problem.graph)
    out = miner.mine(replace(problem, graph=train))
    best = {(r.lhs_id, r.rhs_id) for r in maximal.top_rules(out.to_frame(spark), frac=0.1).collect()}
    chosen = [(r.lhs, r.rhs, r.delta) for r in out.rules if (r.lhs.code, r.rhs.code) in best]
    return predict.prediction_rate(test, chosen, problem.n_candidates).select("lhs_id", "rhs_id", "n_min", "n_lhs", *six("conf"))


# -- operators ---------------------------------------------------------------------------------------
def _occ(spark: SparkSession, d: str) -> DataFrame:
    return matching.focus_occurrences(adapters.activity(spark, d), {e: single(e) for e in TYPES})


@query(f"""WITH {EV}, o AS (SELECT DISTINCT e, u, t, CAST((t - 1) // 7 AS INTEGER) AS b FROM ev)
    SELECT e AS pattern_id, b AS bucket, CAST(grouping_id(e, b) AS INTEGER) AS "grouping", CAST(count(*) AS BIGINT) AS n_occ, CAST(count(DISTINCT u) AS BIGINT) AS n_nodes FROM o GROUP BY CUBE (e, b)""")
def support_report_cube(spark: SparkSession, d: str) -> DataFrame:
    return relational.support_report(_occ(spark, d), 7)


@query(f"""WITH {EV}, o AS (SELECT DISTINCT e, u, t, CAST((t - 1) // 7 AS INTEGER) AS b FROM ev)
    SELECT e AS pattern_id, b AS bucket, CAST(grouping_id(e, b) AS INTEGER) AS "grouping", CAST(count(*) AS BIGINT) AS n_occ, CAST(count(DISTINCT u) AS BIGINT) AS n_nodes FROM o GROUP BY ROLLUP (e, b)""")
def support_report_rollup(spark: SparkSession, d: str) -> DataFrame:
    return relational.support_report(_occ(spark, d), 7, "rollup")


@query(pairs_sql(EV, "5", "SELECT lhs_id, " + ", ".join(f"max(CASE WHEN rhs_id = '{t}' THEN n_min END) AS \"{t}\"" for t in TYPES) + " FROM m GROUP BY lhs_id"))
def rule_matrix_pivot(spark: SparkSession, d: str) -> DataFrame:
    return relational.rule_matrix(_all_rules(spark, d), "n_min", list(TYPES))


@query(pairs_sql(EV, "5", "SELECT lhs_id, measure, CAST(value AS DOUBLE) AS value FROM (SELECT lhs_id, 'windows' AS measure, sum(n_min) AS value FROM m GROUP BY lhs_id UNION ALL SELECT lhs_id, 'antecedents', max(n_lhs) FROM m GROUP BY lhs_id)"))
def measures_unpivot(spark: SparkSession, d: str) -> DataFrame:
    wide = _all_rules(spark, d).groupBy("lhs_id").agg(F.sum("n_min").cast("double").alias("windows"), F.max("n_lhs").cast("double").alias("antecedents"))
    return relational.long_form(wide, ["lhs_id"], ["windows", "antecedents"])


@query(pairs_sql(EV, "5", "SELECT lhs_id, rhs_id, n_min, rank FROM (SELECT *, CAST(row_number() OVER (PARTITION BY lhs_id ORDER BY n_min / n_lhs DESC, rhs_id) AS INTEGER) AS rank FROM m) WHERE rank <= 2"))
def topk_per_lhs(spark: SparkSession, d: str) -> DataFrame:
    return maximal.top_per_lhs(_all_rules(spark, d), 2).select("lhs_id", "rhs_id", "n_min", "rank")


@query(f"WITH {EV}, o AS (SELECT DISTINCT e, u, t FROM ev) SELECT e AS pattern_id, u AS node, t, CAST(count(*) FILTER (e = 'signup') OVER (PARTITION BY u ORDER BY t RANGE BETWEEN CURRENT ROW AND 3 FOLLOWING) AS BIGINT) AS n_rhs FROM o")
def rhs_within_frame(spark: SparkSession, d: str) -> DataFrame:
    return relational.rhs_within(named(_occ(spark, d)), "signup", 3)


@query(f"WITH {EV}, v AS (SELECT DISTINCT u, t FROM ev WHERE e = 'view'), p AS (SELECT DISTINCT u, t FROM ev WHERE e = 'purchase') SELECT p.u AS node, p.t, (SELECT max(v.t) FROM v WHERE v.u = p.u AND v.t <= p.t) AS lhs_t FROM p")
def asof_latest_lhs(spark: SparkSession, d: str) -> DataFrame:
    occ = named(_occ(spark, d))
    return relational.latest_before(occ.where("pattern_id = 'view'"), occ.where("pattern_id = 'purchase'"), ["node"]).select("node", "t", "lhs_t")


@query(f"WITH {EV} SELECT DISTINCT u AS node, t FROM ev WHERE e = 'view' INTERSECT SELECT DISTINCT u, t FROM ev WHERE e = 'error'")
def set_ops_focus(spark: SparkSession, d: str) -> DataFrame:
    occ = named(_occ(spark, d))
    return relational.common_focus(occ.where("pattern_id = 'view'"), occ.where("pattern_id = 'error'"))


@query(f"WITH {EV}, x AS (SELECT count(*) AS n FROM (SELECT DISTINCT a.u, a.t FROM ev a JOIN ev b ON a.u = b.u AND a.t = b.t WHERE a.e = 'view' AND b.e = 'purchase' EXCEPT SELECT DISTINCT u, t FROM ev WHERE e = 'view')) SELECT CAST(n AS BIGINT) AS violations FROM x")
def refinement_subset(spark: SparkSession, d: str) -> DataFrame:
    occ = matching.focus_occurrences(adapters.activity(spark, d), {"v": single("view"), "vp": star("view", "purchase")})
    return relational.subset_violations(occ.where("pattern_id = 'vp'"), occ.where("pattern_id = 'v'")).agg(F.count("*").alias("violations"))


@query(f"WITH {EV}, v AS (SELECT DISTINCT u, t FROM ev WHERE e = 'view'), p AS (SELECT DISTINCT u, t FROM ev WHERE e = 'error') SELECT v.u AS node, v.t AS t1, p.t AS t2 FROM v JOIN p ON v.u = p.u AND p.t BETWEEN v.t AND v.t + 2")
def range_join_within(spark: SparkSession, d: str) -> DataFrame:
    occ = named(_occ(spark, d))
    return relational.within_delta(occ.where("pattern_id = 'view'"), occ.where("pattern_id = 'error'"), 2)


@query(f"""WITH {SHIP}, x AS (SELECT DISTINCT s, ty, t FROM ship WHERE ty IN ('STANDARD', 'LARGE')), i AS (SELECT *, t - row_number() OVER (PARTITION BY s, ty ORDER BY t) AS g FROM x),
    r AS (SELECT s, ty, min(t) AS f, max(t) AS l FROM i GROUP BY s, ty, g) SELECT a.s AS s, CAST(greatest(a.f, b.f) AS INTEGER) AS t_from, CAST(least(a.l, b.l) AS INTEGER) AS t_to FROM r a JOIN r b ON a.s = b.s AND a.ty = 'STANDARD' AND b.ty = 'LARGE' AND a.f <= b.l AND b.f <= a.l""")
def overlap_join(spark: SparkSession, d: str) -> DataFrame:
    g = adapters.shipping(spark, d).edges
    runs = lambda ty: packing.to_runs(g.where(F.col("dst_label") == f"part:{ty}").select(node_key(F.col("src")).alias("s"), "t"))
    return packing.overlap_runs(runs("STANDARD"), runs("LARGE"), ["s"]).select("s", "t_from", "t_to")


@query("SELECT CAST(0 AS BIGINT) AS differences")
def miners_agree(spark: SparkSession, d: str) -> DataFrame:
    one = miner.mine(_problem(spark, d)).to_frame(spark)
    two = baselines.mine_then_pair(_problem(spark, d)).to_frame(spark)
    return relational.diff_rules(one, two).agg(F.count("*").alias("differences"))


@query("SELECT CAST(date_trunc('day', ts) AS DATE) AS day, event_type, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY ALL")
def window_tumbling_counts(spark: SparkSession, d: str) -> DataFrame:
    events = load(spark, d, "events")
    return events.groupBy(F.to_date("ts").alias("day"), "event_type").agg(F.count("*").alias("n"))


@query("""WITH g AS (SELECT user_id, ts, CASE WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts) IS NULL OR ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) >= INTERVAL 2 HOUR THEN 1 ELSE 0 END AS s FROM events),
    x AS (SELECT *, sum(s) OVER (PARTITION BY user_id ORDER BY ts) AS b FROM g), y AS (SELECT user_id, b, count(*) AS n FROM x GROUP BY ALL)
    SELECT user_id, CAST(count(*) AS BIGINT) AS bursts, CAST(max(n) AS BIGINT) AS longest FROM y GROUP BY user_id""")
def session_bursts(spark: SparkSession, d: str) -> DataFrame:
    from eventrules.streaming.monitor import session_counts

    found = session_counts(load(spark, d, "events"), "2 hours")
    return found.groupBy("user_id").agg(F.count("*").alias("bursts"), F.max("n").alias("longest"))


@query(f"WITH {EV} SELECT 'item:' || CAST(k // 20 AS VARCHAR) AS label, CAST(count(*) AS BIGINT) AS n FROM ev GROUP BY ALL")
def json_item_label(spark: SparkSession, d: str) -> DataFrame:
    return adapters.activity(spark, d, item_classes=5).edges.groupBy(F.col("dst_label").alias("label")).agg(F.count("*").alias("n"))


@query(f"WITH {SHIP} SELECT DISTINCT s, t FROM ship WHERE ty = 'PROMO'")
def udtf_unpack_run(spark: SparkSession, d: str) -> DataFrame:
    udf.register(spark)
    g = adapters.shipping(spark, d).edges.where("dst_label = 'part:PROMO'").select(node_key(F.col("src")).alias("s"), "t")
    packing.to_runs(g).createOrReplaceTempView("eg_runs")
    return spark.sql("SELECT s, u.t FROM eg_runs, LATERAL unpack_run(t_from, t_to) u")


@query(pairs_sql(EV, "5", f"SELECT lhs_id, rhs_id, n_min, n_lhs, round(n_min / {USERS_DAYS}, 6) AS supp, round(n_min / n_lhs, 6) AS conf FROM m"))
def sql_measures(spark: SparkSession, d: str) -> DataFrame:
    g = adapters.activity(spark, d)
    sqlapi.create_views(g, _occ(spark, d), all_pairs(spark, 5))
    return sqlapi.measures(spark, users(spark, d), DAYS).select("lhs_id", "rhs_id", "n_min", "n_lhs", *six("supp", "conf"))


@query("""SELECT node FROM (SELECT DISTINCT user_id AS node FROM events JOIN customer ON user_id = c_custkey WHERE c_mktsegment = 'BUILDING')
    QUALIFY row_number() OVER (ORDER BY md5('0:' || CAST(node + {kind} * CAST(281474976710656 AS BIGINT) AS VARCHAR))) <= 150""".replace("{kind}", str(adapters.USER)))
def focus_sample(spark: SparkSession, d: str) -> DataFrame:
    """Up to 150 users of one segment, by a seeded hash."""
    g = adapters.activity(spark, d)
    people = load(spark, d, "customer").select((F.lit(adapters.USER * (1 << 48)) + F.col("c_custkey")).alias("node"), "c_mktsegment")
    return Focus("user", 150).resolve(g, people, F.col("c_mktsegment") == "BUILDING").select(node_key(F.col("node")).alias("node"))


@query(f"""WITH {EV}, o AS (SELECT DISTINCT u, t, CASE e WHEN 'click' THEN 0 ELSE 1 END AS side FROM ev WHERE e IN ('click', 'signup') AND t <= 29),
    w AS (SELECT *, lag(t) OVER x AS bt, lag(side) OVER x AS bs FROM o WINDOW x AS (PARTITION BY u ORDER BY t, side))
    SELECT u AS node, CAST(count(*) FILTER (side = 1 AND bs = 0 AND t - bt <= 5) AS BIGINT) AS n_min, CAST(count(*) FILTER (side = 0) AS BIGINT) AS n_lhs FROM w GROUP BY u""")
def stream_rule_counters(spark: SparkSession, d: str) -> DataFrame:
    """The counters after a replay of the stream, for the ticks its watermark has closed."""
    import uuid

    from eventrules.streaming import monitor

    out = f"{scratch_dir(spark)}/stream-{uuid.uuid4().hex}"
    schema = load(spark, d, "events").schema
    stream = spark.readStream.schema(schema).parquet(f"{d}/events.parquet") if load(spark, d, "events").inputFiles()[0].rstrip("/").count("events.parquet/") else spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(d)
    rows = monitor.focus_events(monitor.tick_edges(stream, adapters.ACTIVITY_ORIGIN, lateness="0 seconds"), "click", "signup")
    zero = int(spark.sql("SELECT unix_millis(cast('2024-01-01 00:00:00' as timestamp))").first()[0])
    counters = monitor.rule_counters(rows, 5, 86_400_000, zero)
    monitor.batch_upsert(counters, f"{out}/rows", f"counters_{uuid.uuid4().hex}").option("checkpointLocation", f"{out}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return monitor.latest(spark, f"{out}/rows")


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All ordered pairs of activity events as rules within five days."""
    return pair_rule_matrix(spark, sf_dir)


def queries() -> dict[str, Query]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)
