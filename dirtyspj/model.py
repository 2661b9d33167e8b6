"""Entity-sets with duplicates: attributes, kinds, combine functions, blocking and resolve functions."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from dirtyspj.functions.combine import LEGAL, CombineFn, merged_type
from dirtyspj.operators.lineage import checkpointed

#: A value's column from one side of a pair, by attribute.
Side = Callable[[str], Column]


@dataclass(frozen=True)
class AttrSpec:
    """kind: numeric, categorical, identifier or reference; combine: how values of one object merge."""

    kind: str
    combine: str | CombineFn

    def __post_init__(self):
        if isinstance(self.combine, CombineFn):
            if self.kind != "numeric":
                raise ValueError("own combine functions are for numbers")
        elif self.combine not in LEGAL.get(self.kind, ()):
            raise ValueError(f"combine function {self.combine} is not defined for a {self.kind} attribute")

    @property
    def is_range(self) -> bool:
        return self.kind == "numeric"

    @property
    def is_set(self) -> bool:
        return self.combine == "UNION"


@dataclass(frozen=True)
class ResolveFn:
    """A test of whether two entities co-refer. unit_cost is a virtual price of one call, for counted costs.

    Where the test is a share of words, ``words`` makes them of the one column's value, and ``share`` is the least Jaccard similarity.
    """

    match: Callable[[Side, Side], Column]
    columns: tuple[str, ...]
    unit_cost: float = 0.0
    words: Callable[[Column], Column] | None = None
    share: float = 0.0

    def __and__(self, other: ResolveFn) -> ResolveFn:
        return ResolveFn(lambda a, b: self.match(a, b) & other.match(a, b), tuple(dict.fromkeys(self.columns + other.columns)), self.unit_cost + other.unit_cost)

    def __or__(self, other: ResolveFn) -> ResolveFn:
        return ResolveFn(lambda a, b: self.match(a, b) | other.match(a, b), tuple(dict.fromkeys(self.columns + other.columns)), self.unit_cost + other.unit_cost)


@dataclass
class EntitySet:
    """A dirty relation.

    key gives an entity's block from its row, as a string or, where blocks overlap, an array of them. With
    ``key_attr`` it is ``key_of`` of that attribute's value alone, so that values can be compared by block.
    """

    name: str
    df: DataFrame
    id_col: str
    attrs: dict[str, AttrSpec]
    resolve: ResolveFn
    key_of: Callable[[Column], Column] | None = None
    key_attr: str | None = None
    key: Column | None = None
    overlapping: bool = False
    #: Members of a block whose pairs one task may test; larger blocks are cut into a grid.
    grid_cap: int = 512
    #: Blocks with larger set signatures are cleaned at once instead of sketched.
    sketch_cap: int = 100_000
    #: Duplicate pairs of a block that one task may close; larger blocks are closed in distributed rounds. None: any number.
    most_edges: int | None = 200_000
    #: For a relation that is dear to derive: its blocks are written once to the checkpoint folder when they are first asked for.
    keep: bool = False
    #: pairs, sorted_window or iterative_merge.
    dedup: str = "pairs"
    window: int = 5
    _blocked: DataFrame | None = field(default=None, repr=False)
    _largest: int | None = field(default=None, repr=False)

    def __post_init__(self):
        missing = {self.id_col, *self.attrs, *self.resolve.columns} - set(self.df.columns)
        if missing:
            raise ValueError(f"{self.name} has no column {sorted(missing)}")
        if self.key is None:
            if not (self.key_of and self.key_attr):
                raise ValueError(f"{self.name} has no blocking function")
            self.key = self.key_of(F.col(self.key_attr))

    @property
    def columns(self) -> list[str]:
        return list(dict.fromkeys([self.id_col, *self.attrs, *self.resolve.columns]))

    def blocked(self) -> DataFrame:
        """The entities with ``block_id``, once for each block; entities without a key stand alone."""
        if self._blocked is None:
            alone = F.concat(F.lit("\u0000"), F.col(self.id_col).cast("string"))
            if self.overlapping:
                keys = F.array_compact(F.array_distinct(self.key))
                keys = F.when(F.size(keys) > 0, keys).otherwise(F.array(alone))
                self._blocked = self.df.select(*self.columns, F.explode(keys).alias("block_id"))
            else:
                self._blocked = self.df.select(*self.columns, F.coalesce(self.key.cast("string"), alone).alias("block_id"))
            if self.keep:
                self._blocked = checkpointed(self._blocked)
        return self._blocked

    def largest_block(self) -> int:
        """Members of the largest block; counted once."""
        if self._largest is None:
            self._largest = self.blocked().groupBy("block_id").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0
        return self._largest

    def object_schema(self) -> T.StructType:
        """Of merged objects: their id, block, members and attributes."""
        id_type = self.df.schema[self.id_col].dataType
        out = [T.StructField("obj_id", id_type), T.StructField("block_id", T.StringType()), T.StructField("members", T.ArrayType(id_type))]
        return T.StructType(out + [T.StructField(a, merged_type(s.combine, self.df.schema[a].dataType)) for a, s in self.attrs.items()])

    def check_ids(self) -> None:
        """Raises if an id is null or repeats."""
        bad = self.df.groupBy(self.id_col).count().where(F.col(self.id_col).isNull() | (F.col("count") > 1))
        if not bad.isEmpty():
            raise ValueError(f"{self.name}.{self.id_col} is not unique")

    def but(self, **changes) -> EntitySet:
        """The same entity-set with other settings."""
        if {"df", "key", "key_of", "key_attr"} & changes.keys():
            changes = {"key": None if self.key_of and "key" not in changes else self.key, "_blocked": None, "_largest": None} | changes
        return replace(self, **changes)
