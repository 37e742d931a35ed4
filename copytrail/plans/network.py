"""Placed programs run as autonomous peers would run them: fragments go where their relations are kept, answers come back.

A placed rule becomes fragments, each with one derived relation in the lead and all its stored relations at one place. A
call is the work of one peer for one caller: it takes the tuples that lead to it, evaluates the fragments of its place
round by round until nothing new is left for it, and calls each peer that a tuple's place names. All calls of a wave are
worked on together, a round of them is one job for each relation, and a call's id is a hash of its caller and its peer. A
peer remembers what it derived and received for the question, so loops end and a tuple is worked on once. Answers fold
back along the calls, wave by wave; then the question's tables are deleted.

Only programs whose rules hold one derived atom each can be forwarded tuple by tuple; for others ``fragments`` raises and
``fixpoint`` is the way.
"""

from __future__ import annotations

import itertools
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from copytrail.model import Store
from copytrail.plans.cut import Cut, cut
from copytrail.plans.placing import NotExecutable, Placed, PlacedProgram, place
from copytrail.plans.rules import Atom, Comparison, Const, Program, Rule, Term, Var, check

#: Stored deltas of a peer's memory that are put together into one table.
COMPACT = 8
#: Waves after which a question is taken to be endless.
MOST_WAVES = 10_000
OWN = ("call", "peer", "here")


@dataclass(frozen=True)
class Fragment:
    """``head`` from the tuples of ``lead`` and the relations that the peer ``place`` keeps; None: where the tuple is."""

    head: Atom
    lead: Atom
    place: Term | None
    local: tuple[Placed, ...]
    tests: tuple[Comparison, ...]


def _names(*atoms: Atom | Placed | Comparison) -> set[str]:
    """The variables of atoms, their places included."""
    terms = [t for a in atoms for t in ((a.left, a.right) if isinstance(a, Comparison) else (*a.terms, getattr(a, "place", None)))]
    return {t.name for t in terms if isinstance(t, Var)}


def fragments(program: PlacedProgram) -> tuple[list[Fragment], dict[str, Term | None]]:
    """The fragments, and the relations that start the program with the place where each starts.

    A rule that changes its place is cut there; what later parts need travels as a relation of its own."""
    out: list[Fragment] = []
    starts: dict[str, Term | None] = {}
    for k, rule in enumerate(program.rules):
        atoms = [a for a in rule.body if isinstance(a, Placed)]
        derived, stored = [a for a in atoms if a.place is None], [a for a in atoms if a.place is not None]
        if len(derived) > 1 or any(a.negated for a in derived):
            raise NotExecutable(f"{rule.head.relation}: tuples of {', '.join(a.relation for a in derived)} need not meet at one peer")
        tests = [c for c in rule.body if isinstance(c, Comparison)]
        lead = Atom(derived[0].relation, derived[0].terms) if derived else Atom(f"start__{k}", ())
        if not derived:
            starts[lead.relation] = stored[0].place if stored else None
        legs = [tuple(g) for _, g in itertools.groupby(stored, key=lambda a: a.place)] or [()]
        bound = _names(lead)
        for n, leg in enumerate(legs):
            bound |= _names(*[a for a in leg if not a.negated])
            ready = tuple(c for c in tests if c.variables <= bound)
            tests = [c for c in tests if c not in ready]
            head = rule.head
            if n < len(legs) - 1:
                later = _names(rule.head, *tests, *itertools.chain(*legs[n + 1 :]))
                head = Atom(f"leg__{k}_{n}", tuple(Var(v) for v in sorted(bound & later)))
            out.append(Fragment(head, lead, leg[0].place if leg else None, leg, ready))
            lead = head
    return out, starts


def asked(program: Program) -> Program:
    """``program`` with a rule of its own for what is handed to whoever asks."""
    arity = next(len(r.head.terms) for r in program.rules if r.head.relation == program.result)
    terms = tuple(Var(f"x{k}") for k in range(arity))
    return check(Program((*program.rules, Rule(Atom("asked", terms), (Atom(program.result, terms),))), "asked"))


def local_relations(store: Store) -> dict[str, DataFrame]:
    """The four relations that peers keep: peer, and the rest by position."""
    tables = {"held": store.held, "edits": store.edits.select("peer", "old_id", "new_id", "at"), "received": store.received, "sent": store.sent}
    return {k: df.toDF("peer", *[f"c{n}" for n in range(len(df.columns) - 1)]) for k, df in tables.items()}


def head_types(parts: list[Fragment], base: dict[str, DataFrame]) -> dict[str, list[T.DataType]]:
    """The types of the derived relations' columns, so that empty ones have them too."""
    known: dict[str, list[T.DataType]] = {f.lead.relation: [] for f in parts if not f.lead.terms}
    while True:
        before = dict(known)
        for f in (f for f in parts if f.head.relation not in known and f.lead.relation in known):
            types = dict(zip((t.name if isinstance(t, Var) else None for t in f.lead.terms), known[f.lead.relation], strict=True))
            for a in f.local:
                fields = base[a.relation].schema.fields
                types |= {t.name: s.dataType for t, s in zip((a.place, *a.terms), fields, strict=True) if isinstance(t, Var) and not a.negated}
            of = lambda t, types=types: types[t.name] if isinstance(t, Var) else T.StringType() if isinstance(t.value, str) else T.DoubleType() if isinstance(t.value, float) else T.LongType()
            known[f.head.relation] = [of(t) for t in f.head.terms]
        if known == before:
            return known


def _value(t: Term) -> Column:
    return F.lit(t.value) if isinstance(t, Const) else F.col(f"v_{t.name}")


def _bound(df: DataFrame, terms: tuple[Term, ...], keep: tuple[str, ...]) -> DataFrame:
    """``keep`` and the variables of an atom, for the rows that agree with its constants and repeated variables."""
    first: dict[str, str] = {}
    for k, t in enumerate(terms):
        if isinstance(t, Const):
            df = df.where(F.col(f"c{k}") == F.lit(t.value))
        elif isinstance(t, Var) and t.name in first:
            df = df.where(F.col(f"c{k}") == F.col(first[t.name]))
        elif isinstance(t, Var):
            first[t.name] = f"c{k}"
            df = df.where(F.col(f"c{k}").isNotNull())
    return df.select(*keep, *[F.col(c).alias(f"v_{v}") for v, c in first.items()])


_COMPARE = {"<": lambda a, b: a < b, "<=": lambda a, b: a <= b, ">": lambda a, b: a > b, ">=": lambda a, b: a >= b, "=": lambda a, b: a == b, "!=": lambda a, b: a != b}


def evaluate(f: Fragment, rows: DataFrame, base: dict[str, DataFrame]) -> DataFrame:
    """call, peer and the head's columns: what the fragment makes of the lead's tuples that are at its place."""
    out = _bound(rows, f.lead.terms, OWN)
    out = out.where("here") if f.place is None else out.where(_value(f.place) == F.col("peer"))
    for a in f.local:
        side = _bound(base[a.relation], a.terms, ("peer",))
        out = out.join(side, [c for c in side.columns if c in out.columns], "left_anti" if a.negated else "inner")
    for c in f.tests:
        out = out.where(_COMPARE[c.op](_value(c.left), _value(c.right)))
    return out.select("call", "peer", *[_value(t).alias(f"c{k}") for k, t in enumerate(f.head.terms)])


def targets(parts: list[Fragment], relation: str, rows: DataFrame) -> DataFrame | None:
    """``rows`` with ``target``: the peers at which fragments can go on from each tuple. A tuple that none asks for has no row."""
    places = {(f.place, f.lead.terms) for f in parts if f.lead.relation == relation}
    made = []
    for spot, terms in places:
        fits = rows
        for k, t in enumerate(terms):
            if isinstance(t, Const):
                fits = fits.where(F.col(f"c{k}") == F.lit(t.value))
        where = F.col("peer") if spot is None else F.lit(spot.value) if isinstance(spot, Const) else F.col(f"c{terms.index(spot)}")
        made.append(fits.withColumn("target", where.cast("string")))
    return reduce(DataFrame.union, made).distinct() if made else None


class Memory:
    """Tuples by peer that were seen for a question, as stored deltas."""

    def __init__(self, compact: int = COMPACT):
        self.parts: dict[str, list[Cut]] = {}
        self.compact = compact

    def unseen(self, relation: str, rows: DataFrame, peer: str) -> DataFrame:
        """Rows whose tuple the peer in the column ``peer`` has not seen."""
        if not (parts := self.parts.get(relation)):
            return rows
        old = reduce(DataFrame.union, [c.df for c in parts]).withColumnRenamed("peer", peer)
        return rows.join(old, old.columns, "left_anti").select(*rows.columns)

    def add(self, relation: str, rows: DataFrame) -> None:
        parts = self.parts.setdefault(relation, [])
        parts.append(cut(rows))
        if len(parts) > self.compact:
            whole = cut(reduce(DataFrame.union, [c.df for c in parts]))
            for c in parts:
                c.drop()
            parts[:] = [whole]

    def drop(self) -> None:
        for c in itertools.chain(*self.parts.values()):
            c.drop()


@dataclass
class Account:
    """``answer``: c0, c1, ... ``calls``: call, parent, peer, wave, delta_rows (sent on), received_rows, carried_rows,
    iterations (rounds in which the peer had something to evaluate), answers. ``returned``: wave, call, parent and n_rows that each
    call gave back."""

    answer: DataFrame
    calls: DataFrame
    returned: DataFrame

    def measures(self, ship: str = "both") -> DataFrame:
        """(measure, value) over the whole question. ``ship``: a caller sends its new rows, or also all found so far."""
        carried = F.col("carried_rows") if ship == "both" else F.lit(0)
        shipped = F.sum(F.when(F.col("wave") > 0, F.col("received_rows") + carried).otherwise(0))
        one = self.calls.agg(F.count_if(F.col("parent").isNotNull()).alias("forwards"), F.countDistinct("peer").alias("peers"), shipped.alias("rows_shipped"), F.max("wave").cast("long").alias("waves"), F.sum("iterations").cast("long").alias("iterations"))
        back = self.returned.where("parent IS NOT NULL").agg(F.count("*").alias("returns"), F.coalesce(F.sum("n_rows"), F.lit(0)).alias("rows_returned"))
        # one row each
        both = one.crossJoin(back)
        return both.select(F.explode(F.map_from_arrays(F.array(*[F.lit(c) for c in both.columns]), F.array(*both.columns))).alias("measure", "value"))


class Question:
    """One program, asked by ``peer``, on its way through the network."""

    def __init__(self, program: Program, store: Store, peer: str):
        self.store, self.spark, self.peer = store, store.spark, peer
        self.placed = place(program)
        self.parts, self.starts = fragments(self.placed)
        self.base = local_relations(store)
        self.types = head_types(self.parts, self.base)
        self.derived, self.received = Memory(), Memory()
        self.temporary: list[Cut] = []

    def _keep(self, df: DataFrame) -> Cut:
        self.temporary.append(made := cut(df))
        return made

    def _first(self) -> tuple[dict[str, list[DataFrame]], dict[str, list[DataFrame]]]:
        """The start of every rule that stands on stored relations alone, at the peer who asks."""
        local, remote = {}, {}
        here = self.spark.range(1).select(F.lit(0).cast("long").alias("call"), F.lit(self.peer).alias("peer"), F.lit(True).alias("here"))
        for relation, spot in self.starts.items():
            if spot is None or spot == Const(self.peer):
                local[relation] = [here]
            else:
                remote[relation] = [here.withColumn("target", F.lit(spot.value))]
        return local, remote

    def _round(self, local: dict[str, Cut]) -> dict[str, Cut]:
        """New tuples of one round over all calls, by relation: call, peer, c0, ..."""
        made: dict[str, list[DataFrame]] = {}
        for f in self.parts:
            if (rows := local.get(f.lead.relation)) and rows.rows:
                made.setdefault(f.head.relation, []).append(evaluate(f, rows.side, self.base))
        new = {}
        for relation, parts in made.items():
            rows = reduce(DataFrame.union, parts)
            tuples = [c for c in rows.columns if c != "call"]
            once = rows.groupBy(*tuples).agg(F.min("call").alias("call")).select("call", *tuples)
            new[relation] = self._keep(self.derived.unseen(relation, once, "peer"))
            if new[relation].rows:
                self.derived.add(relation, new[relation].df.drop("call"))
        return new

    def _wave(self, local: dict[str, list[DataFrame]], remote: dict[str, list[DataFrame]]) -> tuple[list[DataFrame], list[DataFrame]]:
        """All rounds of the calls of a wave; fills ``remote``. Gives the calls of each round, and the answers (call, c0, ...)."""
        rounds, answers = [], []
        now = {k: self._keep(reduce(DataFrame.union, parts)) for k, parts in local.items()}
        while any(c.rows for c in now.values()):
            rounds.append(reduce(DataFrame.union, [c.df.select("call") for c in now.values()]).distinct())
            new, now = self._round(now), {}
            for relation, rows in new.items():
                if not rows.rows:
                    continue
                if relation == self.placed.result:
                    answers.append(rows.df.drop("peer"))
                if (routed := targets(self.parts, relation, rows.df)) is not None:
                    sent = self._keep(routed)
                    now[relation] = self._keep(sent.df.where("target = peer").drop("target").withColumn("here", F.lit(True)))
                    remote.setdefault(relation, []).append(sent.df.where("target <> peer").withColumn("here", F.lit(False)))
        return rounds, answers

    def _forward(self, remote: dict[str, list[DataFrame]]) -> tuple[dict[str, list[DataFrame]], DataFrame | None]:
        """The tuples that peers have not received yet as work of new calls, and (parent, call, peer, n) of what was sent."""
        local, sent = {}, []
        for relation, parts in remote.items():
            rows = reduce(DataFrame.unionByName, parts).drop("peer", "here")
            tuples = [c for c in rows.columns if c != "call"]
            once = rows.groupBy(*tuples).agg(F.min("call").alias("parent"))
            fresh = self._keep(self.received.unseen(relation, once, "target"))
            if not fresh.rows:
                continue
            self.received.add(relation, fresh.df.withColumnRenamed("target", "peer").select("peer", *[c for c in tuples if c != "target"]))
            calls = fresh.df.withColumn("call", F.xxhash64("parent", "target"))
            columns = [c for c in tuples if c != "target"]
            local[relation] = [calls.select("call", F.col("target").alias("peer"), F.lit(False).alias("here"), *columns)]
            sent.append(calls.select("parent", "call", F.col("target").alias("peer")))
        return local, reduce(DataFrame.union, sent).groupBy("parent", "call", "peer").agg(F.count("*").alias("n")) if sent else None

    def run(self) -> Account:
        calls: list[Cut] = []
        answers: list[Cut] = []
        local, remote = self._first()
        entered = self._keep(self.spark.range(1).select(F.lit(None).cast("long").alias("parent"), F.lit(0).cast("long").alias("call"), F.lit(self.peer).alias("peer"), F.lit(0).cast("long").alias("n"), F.lit(0).cast("long").alias("carried")))
        for wave in itertools.count():
            if wave > MOST_WAVES:
                raise RuntimeError("the question does not end")
            rounds, found = self._wave(local, remote)
            local, sent = self._forward(remote)
            per = entered.df
            worked = reduce(DataFrame.union, rounds).groupBy("call").agg(F.count("*").cast("int").alias("iterations")) if rounds else per.select("call", F.lit(0).alias("iterations")).limit(0)
            per = per.join(worked, "call", "left")
            own = self._keep(reduce(DataFrame.union, found) if found else self._none("call"))
            per = per.join(own.df.groupBy("call").agg(F.count("*").alias("answers")), "call", "left")
            if sent is not None:
                sent = self._keep(sent).df
                per = per.join(sent.groupBy(F.col("parent").alias("call")).agg(F.sum("n").alias("delta_rows")), "call", "left")
            else:
                per = per.withColumn("delta_rows", F.lit(None).cast("long"))
            zero = lambda c, t="long": F.coalesce(c, F.lit(0)).cast(t).alias(c)
            table = cut(per.select("call", "parent", "peer", F.lit(wave).alias("wave"), zero("delta_rows"), F.col("n").alias("received_rows"), F.col("carried").alias("carried_rows"), zero("iterations", "int"), zero("answers")))
            calls.append(table)
            answers.append(own)
            if sent is None:
                break
            before = table.df.select(F.col("call").alias("parent"), (F.col("carried_rows") + F.col("received_rows")).alias("carried"))
            entered, remote = self._keep(sent.join(before, "parent").select("parent", "call", "peer", "n", "carried")), {}
        answer, returned = self._folded(calls, answers)
        for c in (*self.temporary, *answers):
            c.drop()
        self.derived.drop()
        self.received.drop()
        return Account(answer, reduce(DataFrame.union, [c.df for c in calls]), returned)

    def _none(self, *before: str) -> DataFrame:
        kinds = self.types.get(self.placed.result, [T.StringType()] * 1)
        fields = [T.StructField(c, T.LongType()) for c in before] + [T.StructField(f"c{k}", t) for k, t in enumerate(kinds)]
        return self.spark.createDataFrame([], T.StructType(fields))

    def _folded(self, calls: list[Cut], answers: list[Cut]) -> tuple[DataFrame, DataFrame]:
        """Answers merged from the last wave to the first, and what each call gave back."""
        below, given = None, []
        for wave in range(len(calls) - 1, -1, -1):
            mine = answers[wave].df if below is None else answers[wave].df.union(below)
            merged = self._keep(mine.distinct())
            counts = merged.df.groupBy("call").agg(F.count("*").alias("n_rows"))
            back = cut(calls[wave].df.select("wave", "call", "parent").join(counts, "call", "left").select("wave", "call", "parent", F.coalesce("n_rows", F.lit(0)).alias("n_rows")))
            given.append(back.df)
            up = calls[wave].df.where("parent IS NOT NULL").select("call", "parent")
            below = merged.df.join(up, "call").drop("call").withColumnRenamed("parent", "call").select(*merged.df.columns)
        return cut(merged.df.drop("call").distinct()).df, reduce(DataFrame.union, given)


def ask(program: Program, store: Store, peer: str) -> Account:
    """``program`` placed, run from ``peer`` through the network, and its answers brought back."""
    return Question(asked(program), store, peer).run()
