"""Cost model: closed forms for the strategies, and the decision whether to clean a block now."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F


def clean_pairs(n):
    """Resolve calls of a block of n entities."""
    return n * (n - 1) / 2


def cost_clean(n, unit: float):
    return unit * clean_pairs(n)


def cost_tree_block(t_b: float, t_o: float, bb: float, bo: float) -> float:
    """Of one sketch's way up the tree."""
    return t_b * bb + t_o * bo


def cost_tree_objects(n, t_b: float, t_o: float, bo: float, oo: float):
    """Of the ways of a cleaned block's n objects."""
    return n * (t_b * bo + t_o * oo)


def cost_clean_now(clean, tree_objects):
    return clean + tree_objects


def cost_evaluate(p: float, clean, tree_objects, tree_block: float):
    """The sketch is tested in any case; the rest follows with probability p."""
    return p * (clean + tree_objects + tree_block) + (1 - p) * tree_block


def decide(p: float, n, unit: float, t_b: float, t_o: float, bb: float, bo: float, oo: float) -> str:
    """CLEAN or EVAL for one block; a tie is EVAL."""
    clean, objects, block = cost_clean(n, unit), cost_tree_objects(n, t_b, t_o, bo, oo), cost_tree_block(t_b, t_o, bb, bo)
    return "CLEAN" if cost_clean_now(clean, objects) < cost_evaluate(p, clean, objects, block) else "EVAL"


def total_clean(unit: float, n: float, d: float) -> float:
    """Cleaning a whole dataset of d entities in blocks of n, by the coarse n squared count of a block."""
    return unit * n * d


def total_clean_first(query: float, clean: float) -> float:
    return query + clean


def total_static(query: float, clean: float, s_b: float, k: float, n: float) -> float:
    """With a linear query cost, of which a sketch's test is k times an object's."""
    return k / n * query + s_b * clean + s_b * query


def static_wins(query: float, clean: float, s_b: float, k: float, n: float) -> bool:
    return clean * (1 - s_b) > query * (k / n + s_b - 1)


def break_even_pass_fraction(query: float, clean: float, k: float, n: float) -> float:
    """The share of blocks that pass at which the static strategy costs what clean-first does."""
    return (clean + query - k / n * query) / (clean + query)


@dataclass
class CostBook:
    """What the sampling phase learns: unit costs, pass fractions and chances to reach the top."""

    resolve: dict[str, float] = field(default_factory=dict)  # by entity-set
    bb: float = 0.0
    bo: float = 0.0
    oo: float = 0.0
    s_b: dict[str, float] = field(default_factory=dict)  # by alias: its selections
    s_o: dict[str, float] = field(default_factory=dict)
    join_b: dict[int, float] = field(default_factory=dict)  # by join predicate
    join_o: dict[int, float] = field(default_factory=dict)
    p: dict[str, float] = field(default_factory=dict)  # by entity-set
    blocks: dict[str, int] = field(default_factory=dict)  # by alias: what is left to meet
    objects: dict[str, int] = field(default_factory=dict)

    @classmethod
    def fixed(cls, resolve, bb: float, bo: float, oo: float, p: float = 0.5, **known) -> CostBook:
        """Given costs, for decisions that don't depend on clocks; resolve may be one number for all."""
        book = cls(bb=bb, bo=bo, oo=oo, **known)
        book._resolve, book._p = resolve, p
        return book

    def unit(self, name: str) -> float:
        default = getattr(self, "_resolve", 0.0)
        return self.resolve.get(name, default if not isinstance(default, dict) else 0.0)

    def reach(self, name: str) -> float:
        return self.p.get(name, getattr(self, "_p", 0.5))

    def expected_tests(self, alias: str, path: list[tuple[str, int]]) -> tuple[float, float]:
        """Block and object tests of one item of an alias along its joins: (partner, join) in order.

        Each partner's items that pass its selections are tested by what survives of the joins before.
        """
        t_b = t_o = 0.0
        live_b = live_o = 1.0
        for partner, j in path:
            blocks = self.blocks.get(partner, 0) * self.s_b.get(partner, 1.0)
            objects = self.objects.get(partner, 0) * self.s_o.get(partner, 1.0)
            t_b += live_b * blocks
            t_o += live_o * objects
            live_b = max(live_b * blocks * self.join_b.get(j, 1.0), 0.0)
            live_o = max(live_o * objects * self.join_o.get(j, 1.0), 0.0)
        return t_b, t_o

    def decision(self, name: str, n: Column, t_b: float, t_o: float) -> Column:
        """CLEAN or EVAL for sketch rows; everything but the block's size is a literal."""
        pairs = n * (n - 1) / 2
        clean = F.lit(self.unit(name)) * pairs
        objects = n * F.lit(t_b * self.bo + t_o * self.oo)
        block, p = cost_tree_block(t_b, t_o, self.bb, self.bo), self.reach(name)
        return F.when(clean + objects < p * (clean + objects + block) + (1 - p) * block, "CLEAN").otherwise("EVAL")


def factor_directions(query: float = 100.0, clean: float = 1000.0, s_b: float = 0.3, k: float = 5.0, n: float = 10.0) -> list[tuple[str, str, str]]:
    """(factor, strategy, direction of cost as the factor grows), read off the closed forms at one setting each."""
    base = {"query": query, "clean": clean, "s_b": s_b, "k": k, "n": n}
    more = {"block pass fraction": {"s_b": 2 * s_b}, "resolve cost": {"clean": 4 * clean}, "block test cost": {"k": 4 * k}, "object test cost": {"query": 4 * query}}
    out = []
    for factor, change in more.items():
        then = base | change
        first = total_clean_first(then["query"], then["clean"]) - total_clean_first(base["query"], base["clean"])
        lazy = total_static(**then) - total_static(**base)
        for strategy, d in (("clean_first", first), ("lazy", lazy)):
            out.append((factor, strategy, "up" if d > 1e-9 else "down" if d < -1e-9 else "flat"))
    return out
