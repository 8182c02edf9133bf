"""The worked example as literal rows, and patterns on it."""

from eventrules.graph import Horizon, TemporalGraph
from eventrules.plans.pattern import Pattern

NODES = {"x1": (1, "member"), "x2": (2, "member"), "x3": (3, "member"), "y1": (11, "friend"), "y2": (12, "friend"), "p1": (21, "poi"), "p2": (22, "poi"), "q": (23, "poi"), "h": (31, "hotel")}
EDGES = [
    ("x1", "y1", "retweet", "34"), ("y1", "x1", "retweet", "34"), ("x2", "y2", "retweet", "34"), ("y2", "x2", "retweet", "34"),
    ("x3", "y2", "retweet", "3"), ("y2", "x3", "retweet", "3"), ("x1", "y2", "retweet", "12345"), ("y1", "p1", "checkin", "34"),
    ("y2", "p1", "checkin", "34"), ("x1", "p1", "checkin", "24"), ("x2", "p1", "checkin", "1234"), ("x3", "p2", "checkin", "145"),
    ("x3", "h", "checkin", "5"), ("p1", "q", "near", "12345"), ("p2", "q", "near", "12345"),
]
ROWS = [(*NODES[a], e, *NODES[b], int(t)) for a, b, e, ticks in EDGES for t in ticks]
SCHEMA = "src long, src_label string, elabel string, dst long, dst_label string, t int"

A = Pattern.parse("(*f:member)-[retweet]->(u:friend), (u)-[retweet]->(f), (u)-[checkin]->(w:poi)")
B = Pattern.parse("(*f:member)-[checkin]->(z:poi), (z)-[near]->(s:poi)")
LATE = Pattern.parse("(*f:member)-[checkin]->(h:hotel)")

OCC = {
    "A": {(1, 3), (1, 4), (2, 3), (2, 4), (3, 3)},
    "B": {(1, 2), (1, 4), (2, 1), (2, 2), (2, 3), (2, 4), (3, 1), (3, 4), (3, 5)},
    "L": {(3, 5)},
}


def example(spark, *, static=False):
    if not static:
        return TemporalGraph(spark.createDataFrame(ROWS, SCHEMA), Horizon(5, "hour"))
    moving = [r for r in ROWS if r[2] != "near"]
    fixed = sorted({r[:5] for r in ROWS if r[2] == "near"})
    return TemporalGraph(spark.createDataFrame(moving, SCHEMA), Horizon(5, "hour"), spark.createDataFrame(fixed, SCHEMA.rsplit(",", 1)[0]))


def found(df):
    out = {}
    for k, n, t in df.select("pattern_id", "node", "t").collect():
        out.setdefault(k, set()).add((n, t))
    return out
