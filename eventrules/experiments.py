"""The experiment workloads: four miners compared, parameters varied, anytime curves, prediction.

Every function returns plain rows (dicts), one per measurement; ``bench.py --experiments`` prints them.
Seconds are means of ``runs`` wall times; verifications are events passed to the matcher."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable
from dataclasses import replace

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from eventrules.operators.focus import Focus
from eventrules.plans import anytime, baselines, miner, predict
from eventrules.plans.maximal import top_rules
from eventrules.sources import adapters, synth

Row = dict[str, object]
MINERS: dict[str, Callable[[miner.Problem], miner.Outcome]] = {
    "interleaved": miner.mine,
    "unpruned": baselines.mine_unpruned,
    "mine-then-pair": baselines.mine_then_pair,
    "isolated": baselines.mine_one_by_one,
    "isolated, parallel": baselines.mine_isolated,
}
FOCUS_LIMIT = 150


def _sampled(problem: miner.Problem, limit: int | None = FOCUS_LIMIT) -> miner.Problem:
    """The problem on a hashed sample of its focus nodes, over a graph that is stored once."""
    edges = problem.graph.edges.persist()
    graph = problem.graph.with_edges(edges)
    focus = Focus(problem.label, limit).resolve(graph).persist()
    return replace(problem, graph=graph, focus=focus, n_candidates=focus.count())


def problems(spark: SparkSession, directory: str) -> dict[str, miner.Problem]:
    """The datasets' stand-ins: sparse trade, dense shipping, activity (stars), and synthetic traffic.
    Thresholds are set so that antecedents begin to die below the size bound."""
    size = adapters.load(spark, directory, "orders").count()
    return {
        "trade": _sampled(miner.Problem(adapters.trade(spark, directory), "customer", 5, 3, 0.03, 0.3, width=64)),
        "shipping": _sampled(miner.Problem(adapters.shipping(spark, directory), "supplier", 5, 2, 0.4, 0.75, width=64)),
        "activity": _sampled(miner.Problem(adapters.activity(spark, directory), "user", 5, 3, 0.2, 0.6, rule_class="itemset", width=64)),
        "synthetic": _sampled(miner.Problem(synth.traffic(spark, 2_000, max(500, size // 20), 30, persistence=3), "vehicle", 5, 2, 0.02, 0.15)),
    }


def timed(run: Callable[[], miner.Outcome], runs: int = 1) -> tuple[float, miner.Outcome]:
    took = []
    for _ in range(runs):
        began = time.monotonic()
        out = run()
        took.append(time.monotonic() - began)
    return sum(took) / runs, out


def _measured(name: str, problem: miner.Problem, runs: int = 1, **extra: object) -> Row:
    seconds, out = timed(lambda: MINERS[name](problem), runs)
    return {**extra, "miner": name, "seconds": round(seconds, 3), "verifications": out.stats.events_verified, "validations": out.stats.rules_validated, "rules": len(out.rules), "occurrence_bits": out.stats.occ_bits, "jobs": out.stats.match_jobs + out.stats.validate_jobs}


def compare(dataset: str, problem: miner.Problem, names: Iterable[str] = tuple(MINERS), runs: int = 3) -> list[Row]:
    """Every miner on one dataset, with speed-ups and saved verifications against each baseline."""
    rows = [_measured(n, problem, runs, dataset=dataset) for n in names]
    best = next((r for r in rows if r["miner"] == "interleaved"), None)
    for r in rows:
        if best:
            r["speedup_of_interleaved"] = round(r["seconds"] / max(best["seconds"], 1e-9), 2)
            r["verifications_saved"] = round(1 - best["verifications"] / max(r["verifications"], 1), 4)
    return rows


def efficiency(spark: SparkSession, directory: str, names: Iterable[str] = tuple(MINERS), runs: int = 3) -> list[Row]:
    return [r for dataset, problem in problems(spark, directory).items() for r in compare(dataset, problem, names, runs)]


def vary(problem: miner.Problem, parameter: str, values: Iterable, names: Iterable[str] = ("interleaved", "unpruned", "mine-then-pair")) -> list[Row]:
    return [_measured(n, replace(problem, **{parameter: v}), parameter=parameter, value=v) for v in values for n in names]


def vary_ticks(problem: miner.Problem, ticks: Iterable[int], names: Iterable[str] = ("interleaved", "isolated")) -> list[Row]:
    return [_measured(n, replace(problem, graph=problem.graph.between(1, t)), parameter="T", value=t) for t in ticks for n in names]


def vary_edges(spark: SparkSession, sizes: Iterable[int], ticks: int = 20) -> list[Row]:
    rows = []
    for size in sizes:
        problem = _sampled(miner.Problem(synth.traffic(spark, 2_000, size, ticks, persistence=2), "vehicle", 5, 2, 0.05, 0.15))
        rows += [_measured(n, problem, parameter="E", value=size) for n in ("interleaved", "mine-then-pair")]
    return rows


def anytime_curves(spark: SparkSession, problem: miner.Problem, quality: float = 0.9, widths: Iterable[int] = ()) -> list[Row]:
    """When each miner has its first rule and ``quality`` of the final confidence mass; and the
    interleaved miner again with batches of the given widths."""
    rows = []
    for name, width in (("interleaved", problem.width), ("mine-then-pair", problem.width), *(("interleaved", w) for w in widths)):
        out = MINERS[name](replace(problem, width=width))
        curve = anytime.quality_curve(anytime.log_frame(spark, out), out.to_frame(spark))
        rows.append({"miner": name, "width": width, "first_rule_ms": out.log[0][0] if out.log else None, "quality": quality, "reached_ms": anytime.time_to_quality(curve, quality).first()[0], "total_ms": out.elapsed_ms})
    return rows


def prediction(spark: SparkSession, problem: miner.Problem, share: float = 0.75, top: float = 0.1) -> Row:
    """Mean and best confidence, on the last ticks, of the top rules of the first."""
    train, test = predict.split(problem.graph, share)
    out = miner.mine(replace(problem, graph=train))
    if not out.rules:
        return {"rules": 0}
    best = {(r.lhs_id, r.rhs_id) for r in top_rules(out.to_frame(spark), frac=top).collect()}
    chosen = [(r.lhs, r.rhs, r.delta) for r in out.rules if (r.lhs.code, r.rhs.code) in best]
    rate = predict.rate_summary(predict.prediction_rate(test, chosen, problem.n_candidates, problem.focus)).first()
    return {"rules": len(chosen), "mean_rate": rate.mean_rate, "best_rate": rate.best_rate}


def all_experiments(spark: SparkSession, directory: str) -> list[tuple[str, list[Row]]]:
    found = problems(spark, directory)
    stars, shipping = found["activity"], found["shipping"]
    return [
        ("efficiency", efficiency(spark, directory)),
        ("vary sigma", vary(stars, "sigma", (0.06, 0.12, 0.2))),
        ("vary theta", vary(replace(stars, sigma=0.1), "theta", (0.3, 0.6, 0.9))),
        ("vary b", vary(stars, "b", (1, 2, 3))),
        ("vary T", vary_ticks(replace(stars, b=2), (10, 20, 30))),
        ("vary E", vary_edges(spark, (500, 1_000, 2_000))),
        ("anytime", [*anytime_curves(spark, replace(stars, sigma=0.06), widths=(16, 4)), *anytime_curves(spark, replace(shipping, b=1))]),
        ("prediction", [prediction(spark, stars), prediction(spark, replace(shipping, b=1))]),
    ]


def spread(problem: miner.Problem) -> int:
    """Distinct ticks with edges, for reports."""
    return problem.graph.edges.agg(F.count_distinct("t")).first()[0]
