"""Flat select-project-join queries: a builder, validation, and a front end for SQL text."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dirtyspj.functions.predicates import COMPARE
from dirtyspj.model import EntitySet

NULL_OPS = {"is_null", "not_null"}
SELECT_OPS = {*COMPARE, "in", *NULL_OPS}


@dataclass(frozen=True)
class Select:
    alias: str
    attr: str
    op: str
    const: object


@dataclass(frozen=True)
class Join:
    left: str
    left_attr: str
    right: str
    right_attr: str


@dataclass(frozen=True)
class SPJQuery:
    """Aliases in the order of the left-deep tree, predicates that all must hold, and output columns (name, alias, attribute).

    modes names the signature of a set attribute, by entity-set and attribute: BKV, U1 (default) or U2.
    An entity-set named in ``clean`` has no duplicates and is never sketched or cleaned.
    """

    aliases: tuple[tuple[str, EntitySet], ...] = ()
    selects: tuple[Select, ...] = ()
    joins: tuple[Join, ...] = ()
    output: tuple[tuple[str, str, str], ...] = ()
    modes: dict[tuple[str, str], str] = field(default_factory=dict)
    clean: frozenset[str] = frozenset()

    def scan(self, alias: str, es: EntitySet, is_clean: bool = False) -> SPJQuery:
        return replace(self, aliases=(*self.aliases, (alias, es)), clean=self.clean | ({es.name} if is_clean else set()))

    def where(self, alias: str, attr: str, op: str, const) -> SPJQuery:
        return replace(self, selects=(*self.selects, Select(alias, attr, op, const)))

    def join(self, left: str, left_attr: str, right: str, right_attr: str) -> SPJQuery:
        return replace(self, joins=(*self.joins, Join(left, left_attr, right, right_attr)))

    def project(self, *columns: tuple[str, str, str]) -> SPJQuery:
        return replace(self, output=(*self.output, *columns))

    def signature(self, es: str, attr: str, mode: str) -> SPJQuery:
        return replace(self, modes={**self.modes, (es, attr): mode})

    # -- what the engine asks --
    def set_of(self, alias: str) -> EntitySet:
        return dict(self.aliases)[alias]

    def sets(self) -> dict[str, EntitySet]:
        return {es.name: es for _, es in self.aliases}

    def attrs_of(self, name: str) -> list[str]:
        """Attributes of an entity-set that the predicates use."""
        used = [s.attr for s in self.selects if self.set_of(s.alias).name == name]
        for j in self.joins:
            used += [a for alias, a in ((j.left, j.left_attr), (j.right, j.right_attr)) if self.set_of(alias).name == name]
        return list(dict.fromkeys(used))

    def modes_of(self, name: str) -> dict[str, str]:
        return {a: m for (n, a), m in self.modes.items() if n == name}

    def validate(self) -> SPJQuery:
        names = [a for a, _ in self.aliases]
        if len(names) != len(set(names)) or not names:
            raise ValueError("aliases must be given and differ")
        for s in self.selects:
            spec = self.set_of(s.alias).attrs[s.attr]
            if s.op not in SELECT_OPS:
                raise ValueError(f"unknown comparison {s.op}")
            if s.op in NULL_OPS:
                if self.set_of(s.alias).name not in self.clean:
                    raise ValueError(f"{s.alias} may hold duplicates: whether a merged value is null can't be told from its block")
                continue
            if not spec.is_range and s.op not in ("=", "in"):
                raise ValueError(f"{s.attr} is no number: it can be compared by equality only")
        for j in self.joins:
            one, other = self.set_of(j.left).attrs[j.left_attr], self.set_of(j.right).attrs[j.right_attr]
            if one.is_range != other.is_range:
                raise ValueError(f"{j.left_attr} and {j.right_attr} can't be joined: one is a number")
            modes = [self.modes_of(self.set_of(a).name).get(b, "U1") for a, b in ((j.left, j.left_attr), (j.right, j.right_attr))]
            if "BKV" in modes:
                sides = [(self.set_of(j.left), j.left_attr), (self.set_of(j.right), j.right_attr)]
                if modes != ["BKV", "BKV"] or any(es.key_attr != a or es.overlapping for es, a in sides) or len({id(es.key_of) for es, _ in sides}) > 1:
                    raise ValueError("a blocking-key signature needs the same key function of this very attribute on both sides")
        for (name, attr), mode in self.modes.items():
            es = self.sets().get(name)
            if es is not None and mode == "BKV" and (es.key_attr != attr or es.overlapping):
                raise ValueError(f"{attr} is not the blocking attribute of {name}")
        met = {names[0]}
        for a in names[1:]:
            if not any({j.left, j.right} <= met | {a} and a in (j.left, j.right) for j in self.joins):
                raise ValueError(f"{a} is joined to nothing before it")
            met.add(a)
        return self


def _conjuncts(expression) -> Iterable:
    """The AND-ed parts of a parsed condition."""
    kind = expression.getClass().getSimpleName()
    if kind == "And":
        yield from _conjuncts(expression.left())
        yield from _conjuncts(expression.right())
    elif kind in ("Or", "Not"):
        raise ValueError("conditions can be combined by AND only")
    else:
        yield expression


_OPS = {"EqualTo": "=", "LessThan": "<", "LessThanOrEqual": "<=", "GreaterThan": ">", "GreaterThanOrEqual": ">="}
_FLIP = {"=": "=", "<": ">", "<=": ">=", ">": "<", ">=": "<="}


def _column(expression) -> tuple[str, str] | None:
    if expression.getClass().getSimpleName() != "UnresolvedAttribute":
        return None
    parts = expression.nameParts()
    names = [parts.apply(i) for i in range(parts.size())]
    if len(names) != 2:
        raise ValueError(f"{'.'.join(names)}: columns are written alias.column")
    return names[0], names[1]


def _relations(plan) -> Iterable[tuple[str, str]]:
    """(alias, table) of the FROM clause in order, and conditions of its joins."""
    kind = plan.getClass().getSimpleName()
    if kind == "SubqueryAlias":
        (_, table), = _relations(plan.child())
        yield plan.identifier().name(), table
    elif kind == "UnresolvedRelation":
        parts = plan.multipartIdentifier()
        name = parts.apply(parts.size() - 1)
        yield name, name
    elif kind == "Join":
        yield from _relations(plan.left())
        yield from _relations(plan.right())
    else:
        raise ValueError(f"{kind} is no part of a flat query")


def _join_conditions(plan) -> Iterable:
    if plan.getClass().getSimpleName() == "Join":
        if plan.joinType().toString() not in ("Inner", "Cross"):
            raise ValueError("dirty relations are joined by inner joins only")
        yield from _join_conditions(plan.left())
        yield from _join_conditions(plan.right())
        if plan.condition().isDefined():
            yield from _conjuncts(plan.condition().get())


def parse_spj(spark: SparkSession, sql: str, sets: dict[str, EntitySet], modes: dict[tuple[str, str], str] | None = None) -> SPJQuery:
    """A flat query from SQL text, by Spark's own parser."""
    plan = spark._jsparkSession.sessionState().sqlParser().parsePlan(sql)
    if plan.getClass().getSimpleName() != "Project":
        raise ValueError("only SELECT ... FROM ... WHERE ... is understood")
    columns, body = plan.projectList(), plan.child()
    conditions = []
    if body.getClass().getSimpleName() == "Filter":
        conditions, body = list(_conjuncts(body.condition())), body.child()
    conditions += list(_join_conditions(body))
    query = SPJQuery(modes=modes or {})
    for alias, table in _relations(body):
        query = query.scan(alias, sets[table])
    for c in conditions:
        op = _OPS.get(c.getClass().getSimpleName())
        if op is None:
            raise ValueError(f"{c.sql()} is no comparison that a flat query may hold")
        left, right = _column(c.left()), _column(c.right())
        if left and right:
            if op != "=":
                raise ValueError(f"{c.sql()}: joins compare by equality")
            query = query.join(*left, *right)
        elif left or right:
            column, constant = (left, c.right()) if left else (right, c.left())
            query = query.where(*column, op if left else _FLIP[op], _constant(constant))
        else:
            raise ValueError(f"{c.sql()} compares no column")
    for i in range(columns.size()):
        e = columns.apply(i)
        kind = e.getClass().getSimpleName()
        if kind == "UnresolvedStar":
            query = query.project(*((f"{alias}_{a}", alias, a) for alias, es in query.aliases for a in es.attrs))
            continue
        name, e = (e.name(), e.child()) if kind == "Alias" else (None, e)
        alias, attr = _column(e)
        query = query.project((name or attr, alias, attr))
    return query.validate()


def _constant(literal):
    value = literal.value()
    if value is None:
        raise ValueError("a comparison with NULL is never true")
    kind = value.getClass().getSimpleName() if hasattr(value, "getClass") else ""
    if kind == "UTF8String":
        return value.toString()
    return float(value.toString()) if kind == "Decimal" else value


def flatten_sets(df: DataFrame) -> DataFrame:
    """Sets as sorted text, for comparisons between engines."""
    return df.select(*(F.array_join(F.array_sort(F.transform(c, lambda x: x.cast("string"))), "|").alias(c) if t.startswith("array") else F.col(c) for c, t in df.dtypes))
