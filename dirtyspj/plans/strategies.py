"""Strategies that answer a query over dirty relations as if all of them had been cleaned first.

A run keeps, for each entity-set, which blocks are cleaned and their objects. The *frontier* of an
alias is the sketches of the other blocks and those objects, after the alias's selections. Polymorphic
joins of the frontiers give composites of ids only; composites without sketches are answers, from the
others a policy picks blocks, these are cleaned, and the next round meets their objects. Since sketches
miss no answer, a block that is in no composite of a round can't be in a later one, so each round meets
only blocks of the one before.

Strategies differ in what is cleaned before the first round and in what a round picks:

    dirty              nothing is ever merged; the wrong answers of the raw rows
    clean_first        all blocks first
    select_then_clean  the blocks that pass the selections first, then nothing is left to pick
    mixed              chosen entity-sets first, the others as lazy
    static             no block first; one round which picks all blocks of all composites
    lazy               no block first; rounds which pick one block of each composite
    adaptive           a sample and the blocks that are cheaper cleaned than tested first; then as lazy
"""

from __future__ import annotations

import time
from collections.abc import Iterable
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dirtyspj.functions.predicates import Operand, compare, eq
from dirtyspj.model import EntitySet
from dirtyspj.operators.clean import clean, unclean
from dirtyspj.operators.lineage import checkpointed, side_by_side
from dirtyspj.operators.poly import ITEM, poly_join, poly_select
from dirtyspj.operators.sketch import block_items, build_sketches, object_items, too_large
from dirtyspj.plans.cost import CostBook, cost_evaluate, cost_tree_block, cost_tree_objects
from dirtyspj.plans.picking import ALL_BLOCKS, PickPolicy
from dirtyspj.plans.query import NULL_OPS, SPJQuery

STRATEGIES = ("dirty", "clean_first", "select_then_clean", "mixed", "static", "lazy", "adaptive")
#: Defaults of the sampling phase: shares of all blocks cleaned and evaluated, and the most of either.
F1, F2, MOST_SAMPLED = 0.05, 0.20, 10_000


@dataclass
class QueryReport:
    """An answer and what it took."""

    answer: DataFrame
    strategy: str
    seconds: float = 0.0
    rounds: int = 0
    resolves: dict[str, int] = field(default_factory=dict)
    blocks: dict[str, int] = field(default_factory=dict)
    cleaned: dict[str, int] = field(default_factory=dict)
    tests: list[dict] = field(default_factory=list)
    phases: dict[str, float] = field(default_factory=dict)
    book: CostBook | None = None


class Run:
    """The state of one query under way."""

    #: Whether joins are written out as soon as they are made.
    eager_joins = False

    def __init__(self, q: SPJQuery, share_aliases: bool = True, count_tests: bool = False):
        self.q, self.shared, self.count_tests = q.validate(), share_aliases, count_tests
        self.owner = {a: es.name if share_aliases else a for a, es in q.aliases}
        self.sets: dict[str, EntitySet] = {self.owner[a]: es for a, es in q.aliases}
        self.attrs = {o: q.attrs_of(es.name) for o, es in self.sets.items()}
        self.modes = {o: q.modes_of(es.name) for o, es in self.sets.items()}
        self.sketches: dict[str, DataFrame] = {}
        self.objects: dict[str, DataFrame | None] = dict.fromkeys(self.sets)
        self.done: dict[str, DataFrame | None] = dict.fromkeys(self.sets)
        self.is_complete: dict[str, bool] = dict.fromkeys(self.sets, False)
        self.alive: dict[str, DataFrame] = {}  # by alias: the only blocks that can still be in an answer
        self.finals: list[DataFrame] = []  # composites of objects, by wave
        self.tests: list[dict] = []
        self.phases: dict[str, float] = {}

    # -- time --
    def _timed(self, phase: str, make):
        began = time.perf_counter()
        out = make()
        self.phases[phase] = self.phases.get(phase, 0.0) + time.perf_counter() - began
        return out

    # -- state --
    def sketch_all(self) -> None:
        names = [o for o in self.sets if not self.is_complete[o]]

        def make(o):
            es = self.sets[o]
            made = checkpointed(build_sketches(es, self.attrs[o], self.modes[o]))
            largest, some = made.agg(F.max("n"), F.max(too_large(es, self.attrs[o]))).first()
            es._largest = largest or 0
            return made, bool(some)

        for o, (made, some) in zip(names, self._timed("initialisation", lambda: side_by_side([lambda o=o: make(o) for o in names])), strict=True):
            self.sketches[o] = made
            if some:
                self.clean(o, made.where(too_large(self.sets[o], self.attrs[o])))

    def clean_all(self, *names: str, as_is: bool = False) -> None:
        """Objects of all blocks, written once as every alias and the answers read them."""
        dirty = [o for o in names if not (as_is or self.sets[o].name in self.q.clean)]
        made = dict(zip(dirty, self._timed("resolution", lambda: side_by_side([lambda o=o: checkpointed(clean(self.sets[o])) for o in dirty])), strict=True))
        for o in names:
            self.objects[o] = made[o] if o in made else unclean(self.sets[o])
            self.is_complete[o] = True

    def clean(self, o: str, blocks: DataFrame) -> int:
        """Cleans these blocks but for those that are; the number of new ones."""
        new = blocks.select("block_id").distinct()
        if self.done[o] is not None:
            new = new.join(self.done[o], "block_id", "left_anti")
        new = checkpointed(new)
        n = new.count()
        if n:
            self._clean_new({o: new})
        return n

    def _clean_new(self, blocks: dict[str, DataFrame]) -> None:
        """Cleans blocks, by entity-set, none of which is cleaned yet."""
        found = self._timed("resolution", lambda: side_by_side([lambda o=o, b=b: checkpointed(clean(self.sets[o], b)) for o, b in blocks.items()]))
        for (o, new), made in zip(blocks.items(), found, strict=True):
            self.objects[o] = made if self.objects[o] is None else self.objects[o].unionByName(made)
            self.done[o] = new if self.done[o] is None else self.done[o].unionByName(new)

    # -- the tree --
    def frontier(self, alias: str, part: tuple[int, int] | None = None) -> DataFrame:
        o = self.owner[alias]
        es, attrs, modes = self.sets[o], self.attrs[o], self.modes[o]
        sides = []
        if not self.is_complete[o]:
            sketches = self.sketches[o]
            if self.done[o] is not None and alias not in self.alive:
                sketches = sketches.join(self.done[o], "block_id", "left_anti")
            sides.append(block_items(es, sketches, attrs))
        if self.objects[o] is not None:
            sides.append(object_items(es, self.objects[o], attrs, modes))
        items = reduce(DataFrame.unionByName, sides)
        if alias in self.alive:  # sketches of live blocks that are not cleaned, and objects of those that are
            live = self.alive[alias].select(F.col("block_id").alias("__block"), "done")
            items = items.join(live, (F.col("block_id") == F.col("__block")) & ((F.col("kind") == "O") == F.col("done")), "left_semi")
        if part is not None:
            items = items.where(F.pmod(F.xxhash64("block_id"), F.lit(part[1])) == part[0])
        return poly_select(items, es, [(s.attr, s.op, s.const) for s in self.q.selects if s.alias == alias], modes)

    def _plain(self, j) -> bool:
        """Whether both sides of a join hold plain strings."""
        return self.modes[self.owner[j.left]].get(j.left_attr) == "U2" and self.modes[self.owner[j.right]].get(j.right_attr) == "U2"

    def composites(self, part: tuple[int, int] | None = None) -> DataFrame:
        """(it_<alias>...) of all item combinations that may satisfy the query; ids only."""
        names = [a for a, _ in self.q.aliases]
        front = {a: self.frontier(a, part if k == 0 else None) for k, a in enumerate(names)}
        if self.count_tests:
            front = {a: checkpointed(f) for a, f in front.items()}
        out = front[names[0]].select(F.struct(*ITEM).alias(f"it_{names[0]}"))
        met = [names[0]]
        for a in names[1:]:
            first = True
            for k, j in enumerate(self.q.joins):
                if a not in (j.left, j.right) or not {j.left, j.right} <= {*met, a}:
                    continue
                other, attr, own = (j.left, j.left_attr, j.right_attr) if j.right == a else (j.right, j.right_attr, j.left_attr)
                edges = self._edges(front[other], front[a], attr, own, self._plain(j)).select(F.col("l").alias(f"it_{other}"), F.col("r").alias(f"it_{a}"))
                if self.count_tests:
                    edges = self._count(k, checkpointed(edges), front[other], front[a], other, a)
                out = out.join(edges, [f"it_{other}"] if first else [f"it_{other}", f"it_{a}"])
                first = False
            met.append(a)
        return out.select(*(f"it_{a}" for a in names))

    def _edges(self, left: DataFrame, right: DataFrame, attr: str, own: str, plain: bool) -> DataFrame:
        return poly_join(left, right, attr, own, plain=plain)

    def _count(self, k: int, edges: DataFrame, left: DataFrame, right: DataFrame, one: str, other: str) -> DataFrame:
        sizes = [{r["kind"]: r["count"] for r in f.groupBy("kind").count().collect()} for f in (left, right)]
        met = {(r["a"], r["b"]): r["count"] for r in edges.groupBy(F.col(f"it_{one}.kind").alias("a"), F.col(f"it_{other}.kind").alias("b")).count().collect()}
        for a in "BO":
            for b in "BO":
                self.tests.append({"join": k, "kind": a + b, "logical": sizes[0].get(a, 0) * sizes[1].get(b, 0), "physical": met.get((a, b), 0)})
        return edges

    def _dirty(self) -> Column:
        return reduce(lambda x, y: x | y, (F.col(f"it_{a}.kind") == "B" for a, _ in self.q.aliases))

    def marks(self, composites: DataFrame, policy: PickPolicy) -> DataFrame:
        """(alias, o, block_id, picked, done) of the blocks in composites: whether they are to be cleaned, and whether they are then clean."""
        names = [a for a, _ in self.q.aliases]
        chosen = composites.withColumn("__a", F.when(self._dirty(), policy.choose(names)))
        picked = lambda a: (F.col(f"it_{a}.kind") == "B") if policy is ALL_BLOCKS else F.coalesce(F.col("__a") == a, F.lit(False))
        each = F.array(*(F.struct(F.lit(a).alias("alias"), F.lit(self.owner[a]).alias("o"), F.col(f"it_{a}.block_id").alias("block_id"), picked(a).alias("picked"), (F.col(f"it_{a}.kind") == "O").alias("clean")) for a in names))
        found = chosen.select(F.explode(each).alias("x")).groupBy("x.alias", "x.o", "x.block_id").agg(F.max("x.picked").alias("picked"), F.max("x.clean").alias("clean"))
        return found.withColumn("done", F.max(F.col("picked") | F.col("clean")).over(Window.partitionBy("o", "block_id"))).drop("clean")

    def rounds(self, policy: PickPolicy, part: tuple[int, int] | None = None) -> int:
        """Cleans until no composite holds a sketch."""
        n, self.alive = 0, {}
        while not all(self.is_complete.values()):
            found = self.composites(part)
            marks = self._timed("tree", lambda found=found: checkpointed(self.marks(found, policy)))
            todo = [r["o"] for r in marks.where("picked").select("o").distinct().collect()]
            if not todo:  # every composite is of objects; those of the next line are all there will be
                self.alive = self._live(marks)
                self.finals.append(found if self.eager_joins or self.count_tests else self.composites(part))
                break
            self._clean_new({o: marks.where((F.col("o") == o) & F.col("picked")).select("block_id").distinct() for o in self.sets if o in todo})
            self.alive = self._live(marks)
            n += 1
        self.alive = {}
        return n

    def _live(self, marks: DataFrame) -> dict[str, DataFrame]:
        return {a: marks.where(F.col("alias") == a).select("block_id", "done") for a, _ in self.q.aliases}

    def answers(self) -> DataFrame:
        """Composites of objects with the query's columns."""
        found = reduce(DataFrame.unionByName, self.finals) if self.finals else self.composites().where(~self._dirty())
        overlapping = [a for a, es in self.q.aliases if es.overlapping]
        for alias, _ in self.q.aliases:
            objects = self.objects[self.owner[alias]]
            if objects is None:
                return self._empty()
            need = list(dict.fromkeys(attr for _, a, attr in self.q.output if a == alias and attr != "obj_id"))
            members = [F.col("members").alias(f"members_{alias}")] if alias in overlapping else []
            side = objects.select(F.col("obj_id").alias(f"id_{alias}"), F.col("obj_id").cast("string").alias(f"ref_{alias}"), F.col("block_id").alias(f"block_{alias}"), *members, *(F.col(c).alias(f"{alias}__{c}") for c in need))
            found = found.join(side, (F.col(f"it_{alias}.ref") == F.col(f"ref_{alias}")) & (F.col(f"it_{alias}.block_id") == F.col(f"block_{alias}")))
        if overlapping:  # the same members in two blocks are one object, and answers are a set
            found = found.dropDuplicates([f"members_{a}" if a in overlapping else f"id_{a}" for a, _ in self.q.aliases])
        return found.select(*self._output())

    def _output(self) -> list[Column]:
        return [(F.col(f"id_{a}") if attr == "obj_id" else F.col(f"{a}__{attr}")).alias(name) for name, a, attr in self.q.output]

    def _empty(self) -> DataFrame:
        spark = next(iter(self.sets.values())).df.sparkSession
        kinds = {a: es.object_schema() for a, es in self.q.aliases}
        return spark.createDataFrame([], ", ".join(f"`{name}` {kinds[a][attr].dataType.simpleString()}" for name, a, attr in self.q.output))

    # -- measures --
    def counts(self) -> tuple[dict[str, int], dict[str, int], dict[str, int]]:
        """(resolve calls, blocks, cleaned blocks) by entity-set, from block sizes."""
        resolves, blocks, cleaned = {}, {}, {}
        for o, es in self.sets.items():
            sizes = self.sketches[o].select("block_id", "n") if o in self.sketches else es.blocked().groupBy("block_id").agg(F.count("*").alias("n"))
            none = es.name in self.q.clean
            taken = sizes if self.is_complete[o] else sizes.join(self.done[o], "block_id", "left_semi") if self.done[o] is not None else sizes.where(F.lit(False))
            pairs = F.coalesce(F.sum(F.col("n") * (F.col("n") - 1) / 2), F.lit(0)).cast("bigint")
            blocks[o] = sizes.count()
            resolves[o], cleaned[o] = (0, 0) if none else taken.agg(pairs, F.count("*")).first()
        return resolves, blocks, cleaned


class TimedRun(Run):
    """A run whose joins are made kind by kind, each written out and timed."""

    eager_joins = True

    def _edges(self, left: DataFrame, right: DataFrame, attr: str, own: str, plain: bool) -> DataFrame:
        out = None
        left, right = checkpointed(left), checkpointed(right)
        kinds = [sorted(r["kind"] for r in side.select("kind").distinct().collect()) for side in (left, right)]
        if not all(kinds):
            return poly_join(left, right, attr, own, plain=plain)
        for a in kinds[0]:
            for b in kinds[1]:
                one, other = left.where(f"kind = '{a}'"), right.where(f"kind = '{b}'")
                phase = {"BB": "block-block", "OO": "object-object"}.get(a + b, "block-object")
                made = self._timed(phase, lambda one=one, other=other: checkpointed(poly_join(one, other, attr, own, plain=plain)))
                out = made if out is None else out.unionByName(made)
        return out


def _select_pass(run: Run, alias: str) -> DataFrame:
    """Blocks of an alias that pass its selections."""
    return run.frontier(alias).where("kind = 'B'").select("block_id")


def sampled_blocks(run: Run, share: float, seed: int, most: int = MOST_SAMPLED) -> dict[str, DataFrame]:
    """About the same number of blocks of each entity-set, by a hash of their key; what a small set can't give, the others do."""
    sizes = {o: s.count() for o, s in run.sketches.items()}
    left, out = min(most, max(len(sizes), round(share * sum(sizes.values())))), {}
    for k, o in enumerate(sorted(sizes, key=sizes.get)):
        take = min(sizes[o], left // (len(sizes) - k))
        left -= take
        out[o] = run.sketches[o].select("block_id").orderBy(F.xxhash64("block_id", F.lit(seed)), "block_id").limit(take)
    return out


def _fraction(part: int, whole: int) -> float:
    return part / whole if whole else 1.0


def sampling_phase(run: Run, f1: float = F1, f2: float = F2, seed: int = 7) -> CostBook:
    """Cleans one sample and evaluates another; the cleaned blocks stay cleaned."""
    book, q = CostBook(), run.q
    for o, blocks in sampled_blocks(run, f1, seed).items():
        began = time.perf_counter()
        run.clean(o, blocks)
        spent = time.perf_counter() - began
        pairs = run.sketches[o].join(run.done[o], "block_id", "left_semi").agg(F.sum(F.col("n") * (F.col("n") - 1) / 2)).first()[0] if run.done[o] is not None else 0
        book.resolve[o] = spent / pairs if pairs else 0.0
    trial = TimedRun(q, run.shared, count_tests=True)
    chosen = {o: checkpointed(b) for o, b in sampled_blocks(run, f2, seed + 1).items()}
    trial.sketches = {o: run.sketches[o].join(chosen[o], "block_id", "left_semi") for o in run.sets}
    trial.objects, trial.is_complete = run.objects, run.is_complete
    top = checkpointed(trial.composites())
    for kind, phase, kinds in (("bb", "block-block", ("BB",)), ("bo", "block-object", ("BO", "OB")), ("oo", "object-object", ("OO",))):
        made = sum(t["logical"] for t in trial.tests if t["kind"] in kinds)
        setattr(book, kind, trial.phases.get(phase, 0.0) / made if made else 0.0)
    known = [x for x in (book.bb, book.bo, book.oo) if x]
    book.bb, book.bo, book.oo = (x or (min(known) if known else 0.0) for x in (book.bb, book.bo, book.oo))  # a kind that the sample never met
    for alias, _ in q.aliases:
        o = run.owner[alias]
        plain = Run(q, run.shared)
        plain.sketches, plain.objects, plain.is_complete = trial.sketches, run.objects, run.is_complete
        passed = {r["kind"]: r["count"] for r in plain.frontier(alias).groupBy("kind").count().collect()}
        tested_b, tested_o = trial.sketches[o].count(), run.objects[o].count() if run.objects[o] is not None else 0
        book.s_b[alias], book.s_o[alias] = _fraction(passed.get("B", 0), tested_b), _fraction(passed.get("O", 0), tested_o)
        rest = run.sketches[o].count()
        book.blocks[alias], book.objects[alias] = rest, tested_o
    for t in trial.tests:
        if t["kind"] in ("BB", "OO") and t["logical"]:
            (book.join_b if t["kind"] == "BB" else book.join_o)[t["join"]] = t["physical"] / t["logical"]
    for o in run.sets:
        mine = [a for a, _ in q.aliases if run.owner[a] == o]
        reached = reduce(DataFrame.unionByName, [top.where(F.col(f"it_{a}.kind") == "B").select(F.col(f"it_{a}.block_id").alias("block_id")) for a in mine]).distinct().count()
        book.p[o] = min(1.0, _fraction(reached, chosen[o].count()))
    return book


def _path(q: SPJQuery, alias: str) -> list[tuple[str, int]]:
    """The partners of an alias along the joins, nearest first."""
    met, out = {alias}, []
    while True:
        step = next(((j.right if j.left in met else j.left, k) for k, j in enumerate(q.joins) if (j.left in met) != (j.right in met)), None)
        if step is None:
            return out
        met.add(step[0])
        out.append(step)


DECIDE_AT = ("scan", "select", "join")


def decisions(run: Run, book: CostBook, at: str = "scan") -> dict[str, DataFrame]:
    """(block_id, n, decision) of sketches, by entity-set. Shared sets are decided for their first alias.

    at: where in the tree the decision stands: above the scans, for all sketches; above the selections, for
    those that pass them; or above the joins, for those that a first round of tests leaves, in which case
    the tests made so far are no longer a cost of evaluating.
    """
    out = {}
    top = checkpointed(run.marks(run.composites(), ALL_BLOCKS)) if at == "join" else None
    for o in run.sets:
        if run.is_complete[o]:
            continue
        mine = [a for a, _ in run.q.aliases if run.owner[a] == o]
        t_b, t_o = book.expected_tests(mine[0], _path(run.q, mine[0]))
        rows = run.sketches[o]
        if at == "select":
            rows = rows.join(reduce(DataFrame.unionByName, [_select_pass(run, a) for a in mine]).distinct(), "block_id", "left_semi")
        if at == "join":
            rows, t_b = rows.join(top.where((F.col("o") == o) & F.col("picked")).select("block_id").distinct(), "block_id", "left_semi"), 0.0
        out[o] = rows.select("block_id", "n", book.decision(o, F.col("n"), t_b, t_o).alias("decision"))
    return out


def run(q: SPJQuery, strategy: str = "lazy", policy: PickPolicy | None = None, waves: int = 1, eager: Iterable[str] = (), share_aliases: bool = True, count_tests: bool = False, book: CostBook | None = None, f1: float = F1, f2: float = F2, decide_at: str = "scan", measure: bool = False) -> QueryReport:
    """Answers the query; with ``measure`` also counts blocks and resolve calls."""
    if strategy not in STRATEGIES or decide_at not in DECIDE_AT:
        raise ValueError(f"unknown strategy {strategy} or place {decide_at}")
    began, policy = time.perf_counter(), policy or PickPolicy.rightmost()
    state = Run(q, share_aliases, count_tests)
    report = QueryReport(None, strategy)
    state.clean_all(*(o for o, es in state.sets.items() if strategy in ("dirty", "clean_first") or es.name in q.clean or (strategy == "mixed" and es.name in eager)), as_is=strategy == "dirty")
    if strategy not in ("dirty", "clean_first"):
        state.sketch_all()
        if strategy == "select_then_clean":
            for o in [o for o in state.sets if not state.is_complete[o]]:
                passing = reduce(DataFrame.unionByName, [_select_pass(state, a) for a, _ in q.aliases if state.owner[a] == o])
                state.clean(o, passing)
        if strategy == "adaptive":
            book = book or sampling_phase(state, f1, f2)
            for o, rows in decisions(state, book, decide_at).items():
                state.clean(o, rows.where("decision = 'CLEAN'"))
        chosen = ALL_BLOCKS if strategy == "static" else policy
        for w in range(waves):
            part = (w, waves) if waves > 1 else None
            report.rounds += state.rounds(chosen, part)
    report.answer, report.book = state.answers(), book
    if measure:
        report.answer = checkpointed(report.answer)
        report.seconds = time.perf_counter() - began
        report.resolves, report.blocks, report.cleaned = ({}, {}, {}) if strategy == "dirty" else state.counts()
    report.tests, report.phases = state.tests, state.phases
    return report


def answer(q: SPJQuery, strategy: str = "lazy", **options) -> DataFrame:
    return run(q, strategy, **options).answer


def run_per_blocking(queries: list[SPJQuery], strategy: str = "lazy", **options) -> DataFrame:
    """The union of the answers of the same query under several blocking functions, each with its own sketches."""
    return reduce(DataFrame.unionByName, [answer(q, strategy, **options) for q in queries]).distinct()


def assert_equivalent(q: SPJQuery, strategies=("clean_first", "lazy"), **options) -> None:
    """Raises unless all strategies give the same set of composite objects."""
    first, *others = [checkpointed(answer(q, s, **(options if s not in ("clean_first", "dirty") else {}))) for s in strategies]
    for name, other in zip(strategies[1:], others, strict=True):
        if not first.exceptAll(other).isEmpty() or not other.exceptAll(first).isEmpty():
            raise AssertionError(f"{name} and {strategies[0]} differ")


def prune_report(q: SPJQuery) -> DataFrame:
    """(alias, step, predicate, read, passed): blocks that each selection reads and lets pass, in order."""
    state = Run(q)
    state.sketch_all()
    out = []
    for alias, _ in q.aliases:
        o = state.owner[alias]
        items = block_items(state.sets[o], state.sketches[o], state.attrs[o])
        for step, s in enumerate(s for s in q.selects if s.alias == alias):
            passed = poly_select(items, state.sets[o], [(s.attr, s.op, s.const)], state.modes[o])
            n, k = items.agg(F.count("*").alias("read")), passed.agg(F.count("*").alias("passed"))
            out.append(n.crossJoin(k).select(F.lit(alias).alias("alias"), F.lit(step).alias("step"), F.lit(f"{s.attr} {s.op} {s.const}").alias("predicate"), "read", "passed"))
            items = passed
    return reduce(DataFrame.unionByName, out)


def predicted_costs(run: Run, book: CostBook) -> list[tuple[str, int, float, float, float, float]]:
    """(entity-set, blocks, cost of cleaning them all, of their objects' tests, of their sketches' tests, of evaluating them) at the book's prices."""
    out = []
    for o in run.sets:
        if run.is_complete[o]:
            continue
        alias = next(a for a, _ in run.q.aliases if run.owner[a] == o)
        t_b, t_o = book.expected_tests(alias, _path(run.q, alias))
        blocks, pairs, n = run.sketches[o].agg(F.count("*"), F.sum(F.col("n") * (F.col("n") - 1) / 2), F.sum("n")).first()
        clean, objects, block = book.unit(o) * (pairs or 0.0), cost_tree_objects(n or 0, t_b, t_o, book.bo, book.oo), blocks * cost_tree_block(t_b, t_o, book.bb, book.bo)
        out.append((o, blocks, clean, objects, block, cost_evaluate(book.reach(o), clean, objects, block)))
    return out


def explain_plan(q: SPJQuery, strategy: str, book: CostBook | None = None) -> str:
    """Our tree with its operators, predicted costs where prices are given, then Spark's plan of the first composites."""
    polymorphic = strategy in ("lazy", "static", "adaptive", "select_then_clean", "mixed")
    lines = [f"Project[{', '.join(name for name, _, _ in q.output)}]"]
    if polymorphic:
        lines.append("  Clean[picked blocks, back to the frontier]")
    for j in reversed(q.joins):
        lines.append(f"  {'Poly' if polymorphic else ''}Join[{j.left}.{j.left_attr} = {j.right}.{j.right_attr}]")
    for a, es in q.aliases:
        tests = " and ".join(f"{s.attr} {s.op} {s.const}" for s in q.selects if s.alias == a)
        chain = ([f"{'Poly' if polymorphic else ''}Select[{tests}]"] if tests else []) + (["Decide"] if strategy == "adaptive" else []) + (["Clean"] if strategy == "clean_first" else []) + [f"Scan[{a}: {es.name}]"]
        lines.append("    " + " <- ".join(chain))
    state = Run(q)
    if strategy in ("dirty", "clean_first"):
        state.clean_all(*state.sets, as_is=strategy == "dirty")
    if polymorphic:
        state.sketches = {o: build_sketches(es, state.attrs[o], state.modes[o]) for o, es in state.sets.items()}
    if polymorphic and book is not None:
        lines += [f"Costs[{o}: {n} blocks, clean now {clean + objects:.6g}, evaluate {evaluate:.6g}]" for o, n, clean, objects, _, evaluate in predicted_costs(state, book)]
    plan = state.composites()._jdf.queryExecution().explainString(q.aliases[0][1].df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
    return "\n".join(lines) + "\n" + plan


def equality(q: SPJQuery, j) -> Column:
    """The exact condition of a join over object columns named <alias>__<attribute>; for checks."""
    sides = [Operand(F.col(f"{a}__{b}"), q.set_of(a).attrs[b].is_set) for a, b in ((j.left, j.left_attr), (j.right, j.right_attr))]
    return eq(*sides)


def reference_answer(q: SPJQuery) -> DataFrame:
    """Clean-first by plain object joins without items or signatures, to check the engine against."""
    out = None
    for alias, es in q.aliases:
        side = (unclean(es) if es.name in q.clean else clean(es)).select(F.col("obj_id").alias(f"id_{alias}"), *(F.col(a).alias(f"{alias}__{a}") for a in es.attrs))
        for s in (s for s in q.selects if s.alias == alias):
            spec, c = es.attrs[s.attr], F.col(f"{alias}__{s.attr}")
            values = list(s.const) if s.op == "in" else [s.const]
            if s.op in NULL_OPS:
                side = side.where(c.isNull() if s.op == "is_null" else c.isNotNull())
                continue
            side = side.where(compare(c, s.op, s.const) if spec.is_range else reduce(lambda x, y: x | y, (eq(Operand(c, spec.is_set), Operand(F.lit(v))) for v in values)))
        if out is None:
            out = side
            continue
        met = {a for a, _ in q.aliases[: [a for a, _ in q.aliases].index(alias) + 1]}
        mine = [j for j in q.joins if alias in (j.left, j.right) and {j.left, j.right} <= met]
        out = out.join(side, reduce(lambda x, y: x & y, (equality(q, j) for j in mine)))
    return out.select(*((F.col(f"id_{a}") if attr == "obj_id" else F.col(f"{a}__{attr}")).alias(name) for name, a, attr in q.output))
