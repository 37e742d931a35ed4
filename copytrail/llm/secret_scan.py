"""Secret scans: patterns of known form, and strings whose characters look random.

Matches of a pattern and the text between them alternate, so their lengths give every position without a loop over
the text. A candidate string is a run of the base64 alphabet with letters and digits. A window slides over it; the
counts of its characters are kept up to date as one enters and one leaves, and with them the sum of c * log2(c),
which gives the window's Shannon entropy. A candidate whose highest window reaches the threshold of its character
class is a finding, unless the allow-list knows its form or a base finding holds it already.

Defined results. A null text is empty and has no spans. Rows are judged one by one. Positions are code points, the
end exclusive. Spans are ordered by start, then by kind as in ``KINDS``. Other columns are not read.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from copytrail.llm.common import bind, once, text_or_empty

#: The patterns of the contract.
ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{14,}"
#: Runs of 16 or more; the look-behind only saves tries inside shorter runs.
HEX = r"(?<![0-9a-f])[0-9a-f]{16,}"
KINDS = ("assign", "access", "hex", "entropy")

ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"
CANDIDATE = r"(?<![A-Za-z0-9+/_=-])[A-Za-z0-9+/_=-]{20,}"
ALLOWED = (
    r"^[0-9a-fA-F]{8}(-[0-9a-fA-F]{4}){3}-[0-9a-fA-F]{12}$",  # UUID
    r"EXAMPLE|example|xxxx|XXXX|1234567890",  # placeholders
    r"^([A-Za-z]+[0-9]*[/_=-]+)+[A-Za-z]*[0-9]*$",  # words and numbers with separators
    r"^[0-9/_=+-]+$",  # dates and numbers
)


@dataclass(frozen=True)
class CharClass:
    """``bits``: the entropy of a window from which on a string of this class is a finding."""

    name: str
    pattern: str
    bits: float


#: The first class that a candidate fits counts.
CLASSES = (CharClass("hex", r"^[0-9a-fA-F]+$", 3.0), CharClass("alnum", r"^[A-Za-z0-9]+$", 3.7), CharClass("base64", r"^[A-Za-z0-9+/_=-]+$", 3.9))
WIDTH = 20
#: Counts of characters are kept in long numbers: ``FIELD`` bits for each, ``FIELDS`` to a number.
FIELD, FIELDS = 5, 12


def running_sum(values: Column) -> Column:
    """Sums of the first 1, 2, ... values, in blocks of about the root of their number."""
    zero = F.array().cast("array<int>")

    def plain(a: Column) -> Column:
        return F.aggregate(a, zero, lambda done, x: F.array_append(done, x + F.coalesce(F.get(done, F.size(done) - 1), F.lit(0))))

    def blocks(a: Column, width: Column) -> Column:
        starts = F.sequence(F.lit(0), F.ceil(F.size(a) / width).cast("int") - 1)
        return F.transform(starts, lambda j: plain(F.slice(a, j * width + 1, width)))

    def joined(parts: Column) -> Column:
        totals = plain(F.transform(parts, lambda x: F.get(x, F.size(x) - 1)))
        return bind(totals, lambda t: F.flatten(F.transform(parts, lambda x, j: F.transform(x, lambda v: v + F.coalesce(F.get(t, j - 1), F.lit(0))))))

    return bind(values, lambda a: F.when(F.size(a) == 0, zero).otherwise(bind(F.ceil(F.sqrt(F.size(a))).cast("int"), lambda width: bind(blocks(a, width), joined))))


SPANS = "array<struct<start:int,kind:int,end:int,value:string>>"


def spans(text: Column, pattern: str, kind: int, group: int = 0) -> Column:
    """All matches of ``pattern``; ``value`` is what ``group`` matched."""

    def placed(found: Column) -> Column:
        gaps = F.transform(F.split(text, pattern, -1), F.length)
        sizes = bind(gaps, lambda g: F.flatten(F.transform(found, lambda m, k: F.array(F.get(g, k), F.length(m)))))
        values = F.regexp_extract_all(text, F.lit(pattern), F.lit(group)) if group else found
        return bind(running_sum(sizes), lambda s: F.transform(values, lambda v, k: F.struct(F.get(s, 2 * k).alias("start"), F.lit(kind).alias("kind"), F.get(s, 2 * k + 1).alias("end"), v.alias("value"))))

    return bind(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), lambda m: F.when(F.size(m) > 0, placed(m)).otherwise(F.array().cast(SPANS)))


def highest_entropy(string: Column, width: int = WIDTH) -> Column:
    """The largest Shannon entropy (bits) of any ``width`` neighbouring characters of ``string``, all of ``ALPHABET``."""
    if width >= 1 << FIELD:
        raise ValueError(f"a window has fewer than {1 << FIELD} characters")
    table = F.array(*[F.lit(c * math.log2(c) if c else 0.0) for c in range(width + 1)])
    fields = [F.struct(F.lit(k // FIELDS).alias("slot"), F.lit(FIELD * (k % FIELDS)).alias("shift"), F.lit(1 << FIELD * (k % FIELDS)).cast("long").alias("one")) for k in range(len(ALPHABET))]
    places = F.transform(F.split(string, ""), lambda c: F.get(F.array(*fields), F.instr(F.lit(ALPHABET), c) - 1))
    slots = -(-len(ALPHABET) // FIELDS)
    start = F.struct(F.array_repeat(F.lit(0).cast("long"), slots).alias("counts"), F.lit(0.0).alias("sum"), F.lit(0.0).alias("best"))

    def count_of(counts: Column, c: Column) -> Column:
        return F.call_function("shiftright", F.get(counts, c["slot"]), c["shift"]).bitwiseAND((1 << FIELD) - 1).cast("int")

    def slide(state: Column, at: Column, p: Column, f: Column) -> Column:
        # nothing leaves (null) while the first window fills
        enters, leaves = F.get(p, at), F.get(p, at - width)

        def moved(c: Column) -> Column:
            same = (c["leaves"]["slot"] == c["enters"]["slot"]) & (c["leaves"]["shift"] == c["enters"]["shift"])
            had = count_of(state["counts"], c["leaves"])
            less = F.coalesce(F.get(f, had - 1) - F.get(f, had), F.lit(0.0))
            has = count_of(state["counts"], c["enters"]) - F.when(same, 1).otherwise(0)
            total = state["sum"] + less + F.get(f, has + 1) - F.get(f, has)
            moves = lambda k, side: F.when(k == c[side]["slot"], c[side]["one"]).otherwise(F.lit(0).cast("long"))
            counts = F.transform(state["counts"], lambda n, k: n + moves(k, "enters") - moves(k, "leaves"))
            bits = F.when(at >= width - 1, F.lit(math.log2(width)) - total / width).otherwise(F.lit(0.0))
            return F.struct(counts.alias("counts"), total.alias("sum"), F.greatest(state["best"], bits).alias("best"))

        return bind(F.struct(enters.alias("enters"), leaves.alias("leaves")), moved)

    return bind(table, lambda f: bind(places, lambda p: F.aggregate(F.sequence(F.lit(0), F.size(p) - 1), start, lambda state, at: slide(state, at, p, f), lambda state: state["best"])))


def random_looking(text: Column, base: Column) -> Column:
    def finding(s: Column) -> Column:
        v = s["value"]
        mixed = v.rlike("[0-9]") & v.rlike("[A-Za-z]")
        for allowed in ALLOWED:
            mixed = mixed & ~v.rlike(allowed)
        known = F.exists(base, lambda b: (b["start"] <= s["start"]) & (b["end"] >= s["end"]))
        bits = F.lit(CLASSES[-1].bits)
        for c in reversed(CLASSES[:-1]):
            bits = F.when(v.rlike(c.pattern), F.lit(c.bits)).otherwise(bits)
        return F.when(mixed & ~known, highest_entropy(v) >= bits).otherwise(F.lit(False))

    return F.filter(spans(text, CANDIDATE, KINDS.index("entropy")), finding)


def _listed(found: Column) -> Column:
    names = F.array(*[F.lit(k) for k in KINDS])
    ordered = F.array_sort(F.transform(found, lambda s: F.struct(s["start"].alias("start"), s["kind"].alias("kind"), s["end"].alias("end"))))
    return F.array_join(F.transform(ordered, lambda s: F.concat_ws(":", F.get(names, s["kind"]), s["start"].cast("string"), s["end"].cast("string"))), ",")


def scan(docs: DataFrame, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """``keep`` with the counts of base kinds, base_sha256, spans and n_entropy."""
    text = F.col("_text")
    assigned = F.filter(spans(text, ASSIGN, 0, 2), lambda s: F.length(s["value"]) >= 12)
    base = once(docs.select(*keep, text_or_empty().alias("_text")), "_base", F.concat(assigned, spans(text, ACCESS, 1), spans(text, HEX, 2)))
    both = once(base, "_more", random_looking(text, F.col("_base")))

    def count(kind: int) -> Column:
        return F.size(F.filter("_base", lambda s: s["kind"] == kind)).cast("long")

    return both.select(
        *keep,
        *[count(k).alias(f"n_{name}") for k, name in enumerate(KINDS[:3])],
        F.sha2(_listed(F.col("_base")), 256).alias("base_sha256"),
        _listed(F.concat("_base", "_more")).alias("spans"),
        F.size("_more").cast("long").alias("n_entropy"),
    )


def _sql() -> str:
    quote = lambda v: "'" + v.replace("'", "''") + "'"
    # DuckDB's patterns have no look-behind; the longest run from the left is the same without
    plain = [(0, ASSIGN, 2), (1, ACCESS, 0), (2, HEX.partition(")")[2], 0), (3, CANDIDATE.partition(")")[2], 0)]
    found = " UNION ALL ".join(
        f"SELECT k, {kind} AS kind, regexp_extract_all(text, {quote(p)}) AS m, regexp_extract_all(text, {quote(p)}, {g}) AS v, regexp_split_to_array(text, {quote(p)}) AS gaps FROM t"
        for kind, p, g in plain
    )
    bits = " ".join(f"WHEN regexp_matches(v, {quote(c.pattern)}) THEN {c.bits}" for c in CLASSES)
    allowed = " OR ".join(f"regexp_matches(v, {quote(a)})" for a in ALLOWED)
    say = "string_agg(name || ':' || a || ':' || z, ',' ORDER BY a, kind, z)"
    return rf"""
WITH t AS (
  SELECT row_number() OVER () AS k, doc_id, coalesce(text, '') AS text FROM documents
), found AS ({found}), spans AS (
  SELECT k, kind, v[i] AS v, (list_sum(list_transform(gaps[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(m[1:i - 1], lambda x: length(x))), 0))::BIGINT AS a, length(m[i]) AS n
  FROM (SELECT *, unnest(range(1, len(m) + 1)) AS i FROM found WHERE len(m) > 0)
), base AS (
  SELECT k, kind, a, a + n AS z FROM spans WHERE kind < 3 AND (kind > 0 OR length(v) >= 12)
), tried AS (
  SELECT k, a, a + n AS z, v, CASE {bits} END AS bits FROM spans
  WHERE kind = 3 AND regexp_matches(v, '[0-9]') AND regexp_matches(v, '[A-Za-z]') AND NOT ({allowed})
    AND NOT EXISTS (SELECT 1 FROM base WHERE base.k = spans.k AND base.a <= spans.a AND base.z >= spans.a + spans.n)
), letters AS (
  SELECT k, a, i, c, count(*) AS n
  FROM (SELECT k, a, i, unnest(string_split(v[i:i + {WIDTH - 1}], '')) AS c FROM (SELECT k, a, v, unnest(range(1, length(v) - {WIDTH - 2})) AS i FROM tried))
  GROUP BY ALL
), windows AS (
  SELECT k, a, i, -sum(n / {WIDTH} * log2(n / {WIDTH})) AS bits FROM letters GROUP BY ALL
), more AS (
  SELECT k, 3 AS kind, a, any_value(z) AS z FROM tried JOIN (SELECT k, a, max(bits) AS most FROM windows GROUP BY ALL) USING (k, a) WHERE most >= bits - 1e-9 GROUP BY k, a
), named AS (
  SELECT *, {list(KINDS)}[kind + 1] AS name FROM (SELECT * FROM base UNION ALL SELECT * FROM more)
), said AS (
  SELECT k, {say} AS spans, {say} FILTER (WHERE kind < 3) AS base, count(*) FILTER (WHERE kind = 0) AS n0, count(*) FILTER (WHERE kind = 1) AS n1, count(*) FILTER (WHERE kind = 2) AS n2, count(*) FILTER (WHERE kind = 3) AS n3
  FROM named GROUP BY k
)
SELECT doc_id, coalesce(n0, 0)::BIGINT AS n_assign, coalesce(n1, 0)::BIGINT AS n_access, coalesce(n2, 0)::BIGINT AS n_hex,
  sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans, coalesce(n3, 0)::BIGINT AS n_entropy
FROM t LEFT JOIN said USING (k)
"""


#: The same in DuckDB, with the entropy of each window worked out anew.
SQL = _sql()
