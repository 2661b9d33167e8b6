"""Measures of runs: virtual costs from counted operations, and where the time of a run goes."""

from __future__ import annotations

import time
from dataclasses import dataclass

from dirtyspj.operators.lineage import checkpointed
from dirtyspj.plans.cost import CostBook
from dirtyspj.plans.picking import PickPolicy
from dirtyspj.plans.query import SPJQuery
from dirtyspj.plans.strategies import QueryReport, TimedRun, run


@dataclass(frozen=True)
class Prices:
    """Of one resolve call and one test of each kind, in any unit."""

    resolve: float = 1e-3
    bb: float = 1e-4
    bo: float = 1e-5
    oo: float = 1e-6


def counted_cost(report: QueryReport, prices: Prices, tests: str = "logical") -> float:
    """What a run would cost at these prices; logical tests are those of a nested loop, physical ones those a hash join makes."""
    per_kind = {"BB": prices.bb, "BO": prices.bo, "OB": prices.bo, "OO": prices.oo}
    return prices.resolve * sum(report.resolves.values()) + sum(per_kind[t["kind"]] * t[tests] for t in report.tests)


def time_breakdown(q: SPJQuery, strategy: str = "lazy", policy: PickPolicy | None = None) -> dict[str, float]:
    """Seconds of a lazy or clean-first run: initialisation, resolution, the three kinds of joins, and iteration, which is the rest."""
    began = time.perf_counter()
    state = TimedRun(q)
    if strategy == "clean_first":
        state.clean_all(*state.sets)
    else:
        state.sketch_all()
        state.rounds(policy or PickPolicy.rightmost())
    checkpointed(state.answers())
    total = time.perf_counter() - began
    parts = {k: state.phases.get(k, 0.0) for k in ("initialisation", "resolution", "block-block", "block-object", "object-object")}
    return parts | {"iteration": max(0.0, total - sum(parts.values())), "total": total}


#: Names of the factors, and what changes when each grows: the query's settings or a price.
FACTORS = {"block pass fraction": {"sb": 0.8}, "object pass fraction": {"so": 0.9}, "resolve cost": {"resolve": 10.0}, "block test cost": {"bb": 10.0, "bo": 10.0}, "dear block tests": {"bb": 5000.0}, "object test cost": {"oo": 10.0}}


def factor_report(make_query, prices: Prices | None = None) -> list[tuple[str, str, float, float]]:
    """(factor, strategy, cost before, cost after) by counted operations.

    make_query(sb, so) gives the query at these pass fractions. The adaptive strategy decides by the
    very prices it is charged.
    """
    prices, base = prices or Prices(), {"sb": 0.3, "so": 0.3}
    reports: dict[tuple, QueryReport] = {}

    def report(setting: dict, strategy: str, p: Prices) -> QueryReport:
        key = (*sorted(setting.items()), strategy, p if strategy == "adaptive" else None)
        if key not in reports:
            q = make_query(**setting)
            sizes = {a: es.blocked().select("block_id").distinct().count() for a, es in q.aliases}
            book = CostBook.fixed(p.resolve, p.bb, p.bo, p.oo, p=setting["sb"], blocks=sizes, s_b=dict.fromkeys(sizes, setting["sb"]))
            reports[key] = run(q, strategy, count_tests=True, measure=True, book=book)
        return reports[key]

    out = []
    for factor, change in FACTORS.items():
        setting = base | {k: v for k, v in change.items() if k in base}
        later = Prices(**{k: getattr(prices, k) * change.get(k, 1.0) for k in ("resolve", "bb", "bo", "oo")})
        for strategy in ("clean_first", "lazy", "adaptive"):
            before, after = report(base, strategy, prices), report(setting, strategy, later)
            out.append((factor, strategy, counted_cost(before, prices), counted_cost(after, later)))
    return out
