"""Which block of a composite to clean next."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class PickPolicy:
    """choose: from the aliases in tree order, the alias whose sketch is picked; it only sees sketches."""

    name: str
    choose: Callable[[list[str]], Column]

    @staticmethod
    def _dirty(alias: str) -> Column:
        return F.col(f"it_{alias}.kind") == "B"

    @staticmethod
    def rightmost() -> PickPolicy:
        return PickPolicy("rightmost", lambda aliases: F.coalesce(*(F.when(PickPolicy._dirty(a), F.lit(a)) for a in reversed(aliases))))

    @staticmethod
    def leftmost() -> PickPolicy:
        return PickPolicy("leftmost", lambda aliases: F.coalesce(*(F.when(PickPolicy._dirty(a), F.lit(a)) for a in aliases)))

    @staticmethod
    def _by_size(pick, name: str) -> PickPolicy:
        def choose(aliases: list[str]) -> Column:
            sized = [F.when(PickPolicy._dirty(a), F.struct(F.col(f"it_{a}.n").alias("n"), F.lit(a).alias("a"))) for a in aliases]
            return (pick(*sized) if len(sized) > 1 else sized[0])["a"]

        return PickPolicy(name, choose)

    @staticmethod
    def smallest() -> PickPolicy:
        return PickPolicy._by_size(F.least, "smallest")

    @staticmethod
    def largest() -> PickPolicy:
        return PickPolicy._by_size(F.greatest, "largest")

    @staticmethod
    def selective(pass_fraction: dict[str, float]) -> PickPolicy:
        """The alias whose objects pass its predicates least often."""
        return PickPolicy("selective", lambda aliases: F.coalesce(*(F.when(PickPolicy._dirty(a), F.lit(a)) for a in sorted(aliases, key=lambda a: pass_fraction.get(a, 1.0)))))


ALL_BLOCKS = PickPolicy("all", lambda aliases: F.lit(None).cast("string"))
