"""Evaluation of rule programs as waves of joins.

Semi-naive: each wave joins what the last wave added with the stored relations, once for every recursive atom of a rule,
and keeps what is new. A wave is one job: the same write cuts the lineage, counts the rows and feeds the next wave. What a wave
added is the small side of its joins and is broadcast if its count says so. Negation runs after the relations that it
reads are complete. The naive engine evaluates everything again in every round; it is there to be compared with.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from copytrail.model import Store
from copytrail.plans.cut import Cut, cut, observed
from copytrail.plans.rules import Anything, Atom, Comparison, Const, Program, Rule, RuleError, Term, Var, check, recursive, strata

#: Waves after which a program is taken to be endless; ids are finite, so only a wrong table gets there.
MOST_WAVES = 10_000


@dataclass
class Report:
    """What an evaluation did: one row for each relation and wave."""

    waves: list[tuple[str, int, int, int]] = field(default_factory=list)

    def add(self, relation: str, wave: int, derived: int, new: int) -> None:
        self.waves.append((relation, wave, derived, new))

    @property
    def derived(self) -> int:
        return sum(w[2] for w in self.waves)

    @property
    def new(self) -> int:
        return sum(w[3] for w in self.waves)

    def table(self, spark) -> DataFrame:
        return spark.createDataFrame(self.waves, "relation string, wave int, derived long, new long")


def base_relations(store: Store) -> dict[str, DataFrame]:
    """The stored relations with columns by position."""
    return {name: df.toDF(*[f"c{k}" for k in range(len(df.columns))]) for name, df in (("held", store.held), ("edits", store.edits.select("peer", "old_id", "new_id", "at")), ("transfers", store.transfers.select("src_peer", "dst_peer", "src_id", "dst_id", "at")))}


def _value(t: Term) -> Column:
    return F.lit(t.value) if isinstance(t, Const) else F.col(t.name)


def matching(df: DataFrame, terms: tuple[Term, ...]) -> DataFrame:
    """The variables of an atom as columns, for the rows that agree with its constants and repeated variables.

    A variable never stands for a missing value; ``*`` may."""
    first: dict[str, str] = {}
    for k, t in enumerate(terms):
        if isinstance(t, Const):
            df = df.where(F.col(f"c{k}") == F.lit(t.value))
        elif isinstance(t, Var) and t.name in first:
            df = df.where(F.col(f"c{k}") == F.col(first[t.name]))
        elif isinstance(t, Var):
            first[t.name] = f"c{k}"
            df = df.where(F.col(f"c{k}").isNotNull())
    return df.select(*[F.col(c).alias(v) for v, c in first.items()]) if first else df.select(F.lit(1).alias("_any")).limit(1)


def _joined(left: DataFrame | None, right: DataFrame, kind: str = "inner") -> DataFrame:
    if left is None:
        return right
    if both := [c for c in right.columns if c in left.columns]:
        return left.join(right, both, kind)
    # atoms without a variable in common: what the program asks for is a product
    return left.join(right, F.lit(True), kind) if kind != "inner" else left.crossJoin(right)


_COMPARE = {"<": lambda a, b: a < b, "<=": lambda a, b: a <= b, ">": lambda a, b: a > b, ">=": lambda a, b: a >= b, "=": lambda a, b: a == b, "!=": lambda a, b: a != b}


def evaluate(rule: Rule, table, first: int | None = None) -> DataFrame:
    """The head's rows. ``table(k, atom)`` is the relation for the k-th body atom; ``first`` leads the joins."""
    todo = [(k, a) for k, a in enumerate(rule.body) if isinstance(a, Atom) and not a.negated]
    out, seen = None, set()
    while todo:
        k, a = next((x for x in todo if x[0] == first), None) or next((x for x in todo if not seen or x[1].variables & seen), todo[0])
        todo.remove((k, a))
        out = _joined(out, matching(table(k, a), a.terms))
        seen |= a.variables
    for c in rule.body:
        if isinstance(c, Comparison):
            out = out.where(_COMPARE[c.op](_value(c.left), _value(c.right)))
    for k, a in enumerate(rule.body):
        if isinstance(a, Atom) and a.negated:
            out = _joined(out, matching(table(k, a), a.terms), "left_anti")
    return out.select(*[_value(t).alias(f"c{k}") for k, t in enumerate(rule.head.terms)])


def _union(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.union, parts)


class Fixpoint:
    """One evaluation of a program. ``compact``: after so many waves the stored deltas are put together. ``given``: the tuples of
    relations that the program leaves to whoever runs it."""

    def __init__(self, store: Store, compact: int = 16, given: dict[str, Cut] | None = None):
        self.spark, self.base, self.report, self.compact = store.spark, base_relations(store), Report(), compact
        self.total: dict[str, list[Cut]] = {k: [c] for k, c in (given or {}).items()}

    def _all(self, relation: str) -> DataFrame:
        return _union([c.df for c in self.total[relation]])

    def _table(self, relation: str) -> DataFrame:
        return self.base[relation] if relation in self.base else self._all(relation)

    def _kept(self, relation: str, wave: int, parts: list[DataFrame]) -> Cut:
        """What of ``parts`` is new, stored."""
        seen = Observation()
        rows = _union(parts).observe(seen, F.count(F.lit(1)).alias("n")).distinct()
        if self.total.get(relation):
            rows = rows.join(self._all(relation), rows.columns, "left_anti")
        kept = cut(rows)
        self.report.add(relation, wave, observed(seen, lambda: kept.rows), kept.rows)
        return kept

    def _facts(self, rule: Rule) -> DataFrame:
        return self.spark.range(1).select(*[_value(t).alias(f"c{k}") for k, t in enumerate(rule.head.terms)])

    def run(self, program: Program, strategy: str = "seminaive") -> DataFrame:
        if missing := set(program.given) - set(self.total):
            raise RuleError(f"{', '.join(sorted(missing))} must be given")
        for group in strata(check(program)):
            if group <= set(program.given):
                continue
            rules = [r for r in program.rules if r.head.relation in group]
            (self._seminaive if strategy == "seminaive" else self._naive)(group, rules)
        return self._all(program.result)

    def _seminaive(self, group: set[str], rules: list[Rule]) -> None:
        start: dict[str, list[DataFrame]] = {d: [] for d in group}
        for r in rules:
            if not recursive(r, group):
                start[r.head.relation].append(evaluate(r, lambda _, a: self._table(a.relation)) if r.body else self._facts(r))
        delta = {d: self._kept(d, 0, parts) for d, parts in start.items() if parts}
        for d in group:
            self.total[d] = [delta[d]] if d in delta else []
        wave = 0
        while any(recursive(r, group) for r in rules) and any(c.rows for c in delta.values()):
            wave += 1
            if wave > MOST_WAVES:
                raise RuntimeError(f"no end after {MOST_WAVES} waves")
            new: dict[str, list[DataFrame]] = {d: [] for d in group}
            before = {d: [c for c in self.total[d] if c is not delta.get(d)] for d in group}
            for r in rules:
                places = recursive(r, group)
                for at in places:
                    led = delta.get(r.body[at].relation)
                    if not led or not led.rows:
                        continue
                    if any(k < at and not before[r.body[k].relation] for k in places):
                        continue

                    def table(k: int, a: Atom, at: int = at, led: Cut = led, places: list[int] = places) -> DataFrame:
                        if k == at:
                            return led.side
                        if k in places and k < at:
                            return _union([c.df for c in before[a.relation]])
                        return self._table(a.relation)

                    new[r.head.relation].append(evaluate(r, table, at))
            delta = {d: self._kept(d, wave, parts) for d, parts in new.items() if parts}
            for d, c in delta.items():
                if c.rows:
                    self.total[d].append(c)
                if len(self.total[d]) > self.compact:
                    *old, last = self.total[d]
                    self.total[d] = [cut(_union([x.df for x in old])), last]

    def _naive(self, group: set[str], rules: list[Rule]) -> None:
        size, wave = -1, 0
        empty: dict[str, DataFrame] = {}
        for d in group:
            self.total[d] = []
        while True:
            known = {d: self._all(d) if self.total[d] else empty.get(d) for d in group}
            found: dict[str, list[DataFrame]] = {d: [] for d in group}
            for r in rules:
                if all(known.get(r.body[k].relation) is not None for k in recursive(r, group)):
                    found[r.head.relation].append(evaluate(r, lambda _, a: known[a.relation] if a.relation in group else self._table(a.relation)) if r.body else self._facts(r))
            now = {}
            for d, parts in found.items():
                seen = Observation()
                now[d] = cut(_union(parts).observe(seen, F.count(F.lit(1)).alias("n")).distinct())
                self.report.add(d, wave, observed(seen, lambda d=d: now[d].rows), now[d].rows - sum(c.rows for c in self.total[d]))
            self.total = self.total | {d: [c] for d, c in now.items()}
            if (after := sum(c.rows for c in now.values())) == size or not any(recursive(r, group) for r in rules):
                return
            size, wave = after, wave + 1


def run(program: Program, store: Store, strategy: str = "seminaive") -> tuple[DataFrame, Report]:
    """The result relation, columns c0, c1, ..., and what its evaluation did."""
    engine = Fixpoint(store)
    return engine.run(program, strategy), engine.report


__all__ = ["Anything", "Fixpoint", "Report", "run"]
