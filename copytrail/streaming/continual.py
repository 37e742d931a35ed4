"""Standing programs: their answers follow new copies, edits and records, and each batch costs what it brings.

The state of a program is one table for each derived relation, and for each rule with a negation its supports: the
bindings of its variables that hold now. A batch is joined with what is stored, at every place where a rule reads the
changed relation, and what follows is derived semi-naively from there. New rows are appended; nothing stored is written
again but when ``compact`` deltas of a table are put together. A support ends when a new row matches its negated
atom, and as rows are only ever added it never comes back. An answer is taken back when its last support ends.

Questions of one program share its plan: a relation that is ``given`` holds them as tuples, the question's id first.

A batch writes to a folder of its own attempt and takes effect by one rename of its mark. A batch that fails leaves nothing that is
read, and one that comes again finds itself done.
"""

from __future__ import annotations

import itertools
import json
import uuid
from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from copytrail.model import Store
from copytrail.plans.cut import Cut, cut, shared_folder
from copytrail.plans.fixpoint import Fixpoint, base_relations, evaluate, matching
from copytrail.plans.placing import place
from copytrail.plans.rules import Atom, Program, Rule, RuleError, Var, check

#: Copies of the records that a question names, downwards, and the peers where they end.
FOLLOW = """
below(?q, ?n, ?j) if ask(?q, ?p, ?i), transfers(?p, ?n, ?i, ?j, *)
below(?q, ?n, ?j) if below(?q, ?p, ?i), transfers(?p, ?n, ?i, ?j, *)
ends(?q, ?p) if below(?q, ?p, ?i), ?p != ?q, not transfers(?p, *, ?i, *, *)
"""
#: The same where a new version at the same peer carries the record on.
FOLLOW_VERSIONS = """
below(?q, ?n, ?j) if ask(?q, ?p, ?i), transfers(?p, ?n, ?i, ?j, *)
below(?q, ?p, ?j) if ask(?q, ?p, ?i), edits(?p, ?i, ?j, *)
below(?q, ?n, ?j) if below(?q, ?p, ?i), transfers(?p, ?n, ?i, ?j, *)
below(?q, ?p, ?j) if below(?q, ?p, ?i), edits(?p, ?i, ?j, *)
ends(?q, ?p) if below(?q, ?p, ?i), ?p != ?q, not transfers(?p, *, ?i, *, *), not edits(?p, ?i, *, *)
"""


def can_change(program: Program) -> bool:
    """Whether later copies or edits can change the answer, with the seeds as they are now.

    A copy read at its source can be followed by another one; read at its target it is the only one there will be.
    """
    if "sent" in place(program).readings():
        return True
    for rule in program.rules:
        for a in rule.positive + rule.negative:
            if a.relation == "edits":
                others = set().union(*[x.variables for x in rule.body if isinstance(x, Atom) and x is not a])
                if not (isinstance(a.terms[2], Var) and a.terms[2].name in others):
                    return True
    return False


class HistoryOnly(ValueError):
    """A question about the past only: ask it once."""


def admit(program: Program, on_past: str = "refuse") -> bool:
    """True if the program may stand; a program about the past is refused, or with ``on_past='once'`` told to run once."""
    if can_change(program):
        return True
    if on_past == "refuse":
        raise HistoryOnly(f"{program.result} reads the past only and would never report again")
    return False


@dataclass
class Work:
    """What one batch cost: rows of new events, rows derived, rounds of it, rows of state after it."""

    batch: int
    events: int
    walked: int
    rounds: int
    state: int


def _union(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.union, parts)


def _less(rows: DataFrame, old: DataFrame | None) -> DataFrame:
    return rows if old is None else rows.join(old.select(*rows.columns), rows.columns, "left_anti")


class Continual:
    """One program that stands over ``store`` and the events after it. ``folder``: its state, which a later object takes up again.

    Negated atoms must be stored relations, and what is derived by negation must be the result: a retraction reaches no further."""

    def __init__(self, program: Program, store: Store, folder: str | None = None, compact: int = 8, on_past: str = "refuse"):
        self.program, self.spark, self.compact = check(program), store.spark, compact
        self.stands = admit(program, on_past)
        self.folder = folder or shared_folder(self.spark)
        self.begin = base_relations(store)
        doubtful = {r.head.relation for r in program.rules if r.negative}
        if any(a.relation in program.derived for r in program.rules for a in r.negative):
            raise RuleError("a standing program negates stored relations only")
        if doubtful - {program.result} or any(a.relation in doubtful for r in program.rules for a in r.positive):
            raise RuleError("what a standing program derives by negation is its result")
        self.sure = [r for r in program.rules if r.head.relation not in doubtful]
        self.tops = [r for r in program.rules if r.head.relation in doubtful]
        #: Of each table the folders that hold it now; schemas; the last batch; questions that ended; rows of state.
        self.tables: dict[str, list[str]] = {}
        self.schemas: dict[str, str] = {}
        self.last, self.gone, self.rows, self.number = -1, [], 0, 0
        self.work: list[Work] = []
        self._reopen()

    # state on disk: <attempt>/<table>, and done/<number>.json, which names the folders that count

    def _fs(self):
        jvm = self.spark._jvm.org.apache.hadoop.fs
        return jvm.Path(self.folder).getFileSystem(self.spark._jsc.hadoopConfiguration()), jvm.Path

    def _reopen(self) -> None:
        """Takes up the state of the last mark that was written whole."""
        fs, path = self._fs()
        if not fs.exists(path(f"{self.folder}/done")):
            return self._start()
        names = [s.getPath().getName() for s in fs.listStatus(path(f"{self.folder}/done"))]
        self.number = max(int(n.split(".")[0]) for n in names if n[0] != ".")
        mark = json.loads(self.spark.read.text(f"{self.folder}/done/{self.number}.json", wholetext=True).first().value)
        self.tables, self.schemas, self.last, self.gone, self.rows = (mark[k] for k in ("tables", "schemas", "last", "gone", "rows"))

    def _commit(self, last: int, tables: dict[str, list[str]], rows: int, gone: list[str] | None = None) -> None:
        """From now on the state is this: the mark is written whole, then renamed; the fields follow."""
        fs, path = self._fs()
        number, gone = self.number + 1, self.gone if gone is None else gone
        draft = path(f"{self.folder}/done/.{uuid.uuid4().hex}")
        out = fs.create(draft, True)
        out.write(json.dumps({"tables": tables, "schemas": self.schemas, "last": last, "gone": gone, "rows": rows}).encode())
        out.close()
        if not fs.rename(draft, path(f"{self.folder}/done/{number}.json")):
            raise RuntimeError(f"mark {number} of {self.folder} was written by somebody else")
        unused = {p for parts in self.tables.values() for p in parts} - {p for parts in tables.values() for p in parts}
        self.number, self.last, self.tables, self.rows, self.gone = number, last, tables, rows, gone
        for p in unused:
            fs.delete(path(p), True)

    def _read(self, table: str, tables: dict[str, list[str]] | None = None) -> DataFrame | None:
        parts = (self.tables if tables is None else tables).get(table)
        return self.spark.read.schema(self.schemas[table]).parquet(*parts) if parts else None

    def _put(self, attempt: str, table: str, df: DataFrame) -> Cut:
        """Rows of a table, written by one job; they count from the commit on."""
        made = cut(df, path=f"{self.folder}/{attempt}/{table}-{uuid.uuid4().hex[:8]}")
        self.schemas.setdefault(table, ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in made.df.schema.fields))
        return made

    # what is known

    def _base(self, relation: str, fresh: dict[str, Cut]) -> DataFrame:
        parts = [self.begin[relation], self._read(f"base-{relation}"), fresh[relation].df if relation in fresh else None]
        return _union([p for p in parts if p is not None])

    def _state(self, relation: str, new: dict[str, list[Cut]]) -> DataFrame | None:
        old = self._read(relation)
        if old is not None and self.gone and self.program.given:
            old = old.where(~F.col("c0").isin(self.gone))
        parts = [*([old] if old is not None else []), *[c.df for c in new.get(relation, [])]]
        return _union(parts) if parts else None

    def _supports(self, n: int, tables: dict[str, list[str]] | None = None) -> DataFrame | None:
        """The bindings of the n-th rule with a negation that hold."""
        plus, minus = self._read(f"plus-{n}", tables), self._read(f"minus-{n}", tables)
        if plus is None:
            return None
        question = self.tops[n].head.terms[0]
        if self.gone and self.program.given and isinstance(question, Var):
            plus = plus.where(~F.col(question.name).isin(self.gone))
        return _less(plus, minus)

    @staticmethod
    def _heads(rule: Rule, bindings: DataFrame) -> DataFrame:
        return bindings.select(*[(F.col(t.name) if isinstance(t, Var) else F.lit(t.value)).alias(f"c{k}") for k, t in enumerate(rule.head.terms)])

    # what a batch does

    def _occurrences(self, rule: Rule, changed: dict[str, Cut], look) -> list[DataFrame]:
        """The rule's heads, once for every place where it reads something that changed, with that place in the lead."""
        out = []
        for at, a in enumerate(rule.body):
            if isinstance(a, Atom) and not a.negated and a.relation in changed and changed[a.relation].rows:
                if all(look(x) is not None for k, x in enumerate(rule.body) if isinstance(x, Atom) and not x.negated and k != at):
                    out.append(evaluate(rule, lambda k, x, at=at, a=a: changed[a.relation].side if k == at else look(x), at))
        return out

    def _derive(self, attempt: str, fresh: dict[str, Cut], given: dict[str, Cut]) -> tuple[dict[str, list[Cut]], int]:
        """New rows of the relations without negation, and the rounds they took."""
        new: dict[str, list[Cut]] = {k: [c] for k, c in given.items()}
        look = lambda a: self._base(a.relation, fresh) if a.relation in self.begin else self._state(a.relation, new)
        changed, rounds = {**fresh, **given}, 0
        while any(c.rows for c in changed.values()):
            made: dict[str, list[DataFrame]] = {}
            for r in self.sure:
                made.setdefault(r.head.relation, []).extend(self._occurrences(r, changed, look))
            rounds, changed = rounds + 1, {}
            for relation, parts in made.items():
                if parts:
                    changed[relation] = self._put(attempt, relation, _less(_union(parts).distinct(), self._state(relation, new)))
            for relation, c in changed.items():
                if c.rows:
                    new.setdefault(relation, []).append(c)
        return new, rounds

    def _bindings(self, rule: Rule) -> Rule:
        """``rule`` without its negations, its head all that its atoms bind."""
        names = sorted(set().union(*[a.variables for a in rule.positive]))
        return Rule(Atom(rule.head.relation, tuple(map(Var, names))), tuple(a for a in rule.body if not (isinstance(a, Atom) and a.negated)))

    def _weigh(self, attempt: str, n: int, fresh: dict[str, Cut], new: dict[str, list[Cut]]) -> tuple[Cut | None, Cut | None]:
        """Supports of the n-th rule with a negation that begin and that end."""
        rule, look = self.tops[n], lambda a: self._base(a.relation, fresh) if a.relation in self.begin else self._state(a.relation, new)
        whole = self._bindings(rule)
        names = [t.name for t in whole.head.terms]
        changed = {**fresh, **{k: Cut(_union([c.df for c in parts]), sum(c.rows for c in parts)) for k, parts in new.items()}}
        old = self._supports(n)
        plus = minus = None
        if found := self._occurrences(whole, changed, look):
            rows = _union(found).toDF(*names).distinct()
            for a in rule.negative:
                no = matching(self._base(a.relation, fresh), a.terms)
                rows = rows.join(no, [c for c in no.columns if c in names], "left_anti")
            plus = self._put(attempt, f"plus-{n}", _less(rows, old))
        ended = [old.join(F.broadcast(no) if fresh[a.relation].side is not fresh[a.relation].df else no, [c for c in no.columns if c in names], "left_semi") for a in rule.negative if old is not None and a.relation in fresh and fresh[a.relation].rows for no in [matching(fresh[a.relation].df, a.terms)]]
        if ended:
            minus = self._put(attempt, f"minus-{n}", _union(ended).distinct())
        return plus, minus

    def _advance(self, batch: int, fresh: dict[str, Cut], given: dict[str, Cut], attempt: str) -> DataFrame:
        """Derives what follows, commits it, and gives the changes: op and the result's columns."""
        new, rounds = self._derive(attempt, fresh, given)
        tables = {k: list(v) for k, v in self.tables.items()}
        add = lambda table, c: tables.setdefault(table, []).append(c.path) if c is not None and c.rows else None
        for name, c in fresh.items():
            add(f"base-{name}", c)
        for name, parts in new.items():
            for c in parts:
                add(name, c)
        walked = sum(c.rows for k, parts in new.items() if k not in given for c in parts)
        rows = self.rows + walked + sum(c.rows for c in given.values())
        if self.tops:
            touched, moved = [], []
            for n, rule in enumerate(self.tops):
                plus, minus = self._weigh(attempt, n, fresh, new)
                add(f"plus-{n}", plus)
                add(f"minus-{n}", minus)
                rows += (plus.rows if plus else 0) - (minus.rows if minus else 0)
                touched += [self._heads(rule, c.df) for c in (plus, minus) if c is not None and c.rows]
                moved.append((rule, self._supports(n), self._supports(n, tables)))
            changes = self._changes(touched, moved)
        else:
            found = new.get(self.program.result, [])
            changes = _union([c.df for c in found]).withColumn("op", F.lit("+")) if found else self._no_changes()
        # what the changes are read from may go with the next compaction
        changes = cut(changes).df
        self._compact(attempt, tables)
        self._commit(batch, tables, rows)
        self.work.append(Work(batch, sum(c.rows for c in fresh.values()), walked, rounds, rows))
        return changes

    def _no_changes(self) -> DataFrame:
        table = self._read(self.program.result)
        fields = table.schema.fields if table is not None else [T.StructField(f"c{k}", T.StringType()) for k in range(next(len(r.head.terms) for r in self.program.rules if r.head.relation == self.program.result))]
        return self.spark.createDataFrame([], T.StructType([*fields, T.StructField("op", T.StringType())]))

    def _changes(self, touched: list[DataFrame], moved: list[tuple[Rule, DataFrame | None, DataFrame | None]]) -> DataFrame:
        """Only answers whose supports changed are looked at, before and after."""
        if not touched:
            return self._no_changes()
        some = cut(_union(touched).distinct())
        keys = some.df.columns

        def live(which: int) -> DataFrame:
            parts = [self._heads(m[0], m[which]) for m in moved if m[which] is not None]
            return _union(parts).join(some.side, keys, "left_semi").distinct() if parts else some.df.limit(0)

        before, after = live(1), live(2)
        return before.join(after, keys, "left_anti").withColumn("op", F.lit("-")).union(after.join(before, keys, "left_anti").withColumn("op", F.lit("+")))

    def _compact(self, attempt: str, tables: dict[str, list[str]]) -> None:
        """Tables of more than ``compact`` deltas become one; supports that ended and questions that were cancelled leave them."""
        for name in [k for k, parts in tables.items() if len(parts) > self.compact]:
            kind, _, n = name.partition("-")
            if kind in ("plus", "minus"):
                live = self._supports(int(n), tables)
                tables[f"plus-{n}"], tables[f"minus-{n}"] = ([self._put(attempt, f"plus-{n}", live).path] if live is not None else []), []
            else:
                rows = self._read(name, tables)
                if self.gone and name in self.program.derived and self.program.given:
                    rows = rows.where(~F.col("c0").isin(self.gone))
                tables[name] = [self._put(attempt, name, rows).path]

    # what a user calls

    def _start(self) -> None:
        """The first answers, from what the store holds. Rules that read stored relations alone are evaluated whole."""
        attempt = uuid.uuid4().hex
        fresh: dict[str, Cut] = {}
        first = {}
        for r in self.sure:
            if not any(a.relation in self.program.derived for a in r.positive) and r.body:
                first.setdefault(r.head.relation, []).append(evaluate(r, lambda _, a: self.begin[a.relation]))
        given = {k: self._put(attempt, k, _union(parts).distinct()) for k, parts in first.items()}
        if given:
            self._advance(-1, fresh, given, attempt)

    def ask(self, questions: DataFrame) -> DataFrame:
        """New questions, as tuples of the given relation in the order of its terms; gives their first answers as changes."""
        (relation,) = self.program.given
        attempt = uuid.uuid4().hex
        rows = questions.toDF(*[f"c{k}" for k in range(len(questions.columns))]).distinct()
        gone = [g for g in self.gone if rows.where(F.col("c0") == g).isEmpty()]
        if gone != self.gone:
            self.purge(gone)
        return self._advance(self.last, {}, {relation: self._put(attempt, relation, _less(rows, self._state(relation, {})))}, attempt)

    def on_batch(self, batch: int, **events: DataFrame) -> DataFrame | None:
        """Takes in new rows of ``transfers``, ``edits`` or ``held`` and gives the changes; None if the batch was taken in before."""
        if batch <= self.last:
            return None
        attempt = uuid.uuid4().hex
        fresh = {k: self._put(attempt, f"base-{k}", df.select(*self._columns(k, df)).toDF(*self.begin[k].columns).distinct()) for k, df in events.items()}
        return self._advance(batch, fresh, {}, attempt)

    @staticmethod
    def _columns(relation: str, df: DataFrame) -> list[str]:
        known = {"transfers": ["src_peer", "dst_peer", "src_id", "dst_id", "at"], "edits": ["peer", "old_id", "new_id", "at"]}
        return known.get(relation, df.columns)

    def cancel(self, question: str) -> None:
        """The question ends: nothing of it is read from now on, and ``purge`` or the next compaction deletes its rows."""
        self._commit(self.last, self.tables, self.rows, [*self.gone, question])

    def purge(self, still_gone: list[str] | None = None) -> None:
        """Deletes the rows of cancelled questions."""
        attempt, tables = uuid.uuid4().hex, {}
        for name, parts in self.tables.items():
            kind, _, n = name.partition("-")
            rows = self._supports(int(n)) if kind == "plus" else None if kind == "minus" else self._state(name, {}) if name in self.program.derived else None
            tables[name] = parts if kind == "base" else [self._put(attempt, name, rows).path] if rows is not None else []
        rows = sum(self._read(k, tables).count() for k, parts in tables.items() if parts and not k.startswith("base-"))
        self._commit(self.last, tables, rows, still_gone or [])

    def snapshot(self) -> DataFrame:
        """The answers now; to be read before the next batch."""
        if not self.tops:
            rows = self._state(self.program.result, {})
            return rows if rows is not None else self._no_changes().drop("op")
        parts = [self._heads(rule, s) for n, rule in enumerate(self.tops) if (s := self._supports(n)) is not None]
        return _union(parts).distinct() if parts else self._no_changes().drop("op")

    def follow(self, stream: DataFrame, checkpoint: str, report: Callable[[DataFrame, int], None] = lambda changes, batch: None, relation: str = "transfers"):
        """Takes in a stream batch by batch; ``report`` gets the changes of each batch."""

        def take(df: DataFrame, batch: int) -> None:
            if (changes := self.on_batch(batch, **{relation: df})) is not None:
                report(changes, batch)

        return stream.writeStream.foreachBatch(take).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def slices(rows: DataFrame, number, folder: str) -> list[int]:
    """Rows dealt into files by ``number`` (a column), one after the other, as a source of a stream. Returns the numbers."""
    known = cut(rows.withColumn("_slice", number)).df
    found = sorted(r[0] for r in known.select("_slice").distinct().collect())
    for n in found:
        known.where(F.col("_slice") == n).drop("_slice").coalesce(1).write.mode("append").parquet(folder)
    return found


def polling(program: Program, store: Store, batches: list[DataFrame], questions: DataFrame) -> list[Work]:
    """The same program asked again from the start after each batch of copies, for comparison."""
    out = []
    asks = cut(questions.toDF(*[f"c{k}" for k in range(len(questions.columns))]).distinct())
    (relation,) = program.given
    for k, upto in enumerate(itertools.accumulate(batches, DataFrame.union)):
        engine = Fixpoint(Store(store.record_set, store.held, store.edits, store.transfers.limit(0).union(upto.select(*store.transfers.columns))), given={relation: asks})
        engine.run(program)
        walked = sum(w[3] for w in engine.report.waves if w[0] != program.result)
        out.append(Work(k, 0, walked, max(w[1] for w in engine.report.waves), walked))
    return out


def follow(text: str = FOLLOW) -> Program:
    """One of the programs above, with the questions given as ask(question, peer, record)."""
    from copytrail.plans.rules import parse

    return parse(text, given=("ask",))


__all__ = ["FOLLOW", "FOLLOW_VERSIONS", "Continual", "HistoryOnly", "SparkSession", "Work", "admit", "can_change", "follow", "polling", "slices"]
