"""URL filters: pattern rules, indexed by their rarest literal token.

Every match of a rule holds the rule's literal tokens (runs of letters and digits between other characters), so a
URL that lacks the rarest of them cannot match. The tokens of each URL look up candidate rules in that index, and
only candidates run their regular expression. Rules without any literal token run on every URL; there should be none.

Host rules (``example.com/en/``) fit a host, its subdomains and paths that start alike; the longest that fits
decides. URLs that no host rule fits go to the pattern rules: the one with the lowest number decides, and without
any the URL is allowed.

Defined results. A null URL and one without ``://`` have an empty host and path and no rule fits. Rows are judged
one by one, so repeated rows and ids stay repeated. Other columns are not read.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from copytrail.llm.common import LOWER, UPPER, once

#: The host rules of the contract.
HOST_RULES = (("allow", "com/"), ("block", "example.com/en/"), ("allow", "www.example.com/en/"), ("block", "net/es/"), ("block", "net/fr/"))
#: Pattern rules on host and path and query, folded to lower case; the first that matches decides.
PATTERN_RULES = (
    ("allow", r"^blog\.[a-z0-9.-]+\.org/en/"),
    ("block", r"[?&]utm_source=feed(&|#|$)"),
    ("block", r"[?&]ref=[a-z0-9]+"),
    ("block", r"^m\.[a-z0-9.-]+\.(org|net)/"),
    ("block", r"/casino/"),
    ("block", r"/poker/"),
    ("block", r"/wp-login\.php"),
    ("block", r"/[0-9]+\.html$"),
)
#: One token of a URL: the pieces that rules are indexed by.
TOKEN = r"[a-z0-9]+"


@dataclass(frozen=True)
class Rule:
    """``order``: among rules that match, the largest decides. ``tokens``: whole tokens that every match holds."""

    order: int
    verdict: str
    name: str
    pattern: str
    tokens: tuple[str, ...]


def host_rule(verdict: str, fits: str) -> Rule:
    host, _, path = fits.partition("/")
    return Rule(10**6 + len(fits), verdict, fits, rf"^([^/]*\.)?{re.escape(host)}/{re.escape(path)}", tuple(re.findall(TOKEN + "(?=[^a-z0-9])", fits.lower())))


def whole_tokens(pattern: str) -> tuple[str, ...]:
    """Literal runs of ``pattern`` that stand in every match as whole tokens: outside groups and classes, not
    repeated, and bordered on both sides by a literal that is no letter or digit, by a class of such, or by an end."""
    inside, other, border = "\0", "\1", "\2"
    flat = re.sub(r"\\[A-Za-z0-9]", inside, pattern)
    flat = re.sub(r"(?<!\\)\[(\^?(?:\\.|[^\]])*)\]", lambda m: inside if m[1][0] == "^" or re.search("[A-Za-z0-9]", m[1]) else border, flat)
    while (less := re.sub(r"(?<!\\)\((?:\\.|[^()\\])*\)", other, flat)) != flat:
        flat = less
    flat = re.sub(r"\{[^}]*\}", "*", re.sub(r"(?<!\\)\.", inside, flat))
    if re.search(r"(?<!\\)\|", flat):
        return ()
    flat = re.sub(rf"{border}[*?]", inside, flat).replace(f"{border}+", border).replace("\\", "")
    found = [(flat[m.start() - 1 : m.start()], m[0], flat[m.end() : m.end() + 1]) for m in re.finditer(TOKEN, flat)]
    return tuple(t for before, t, after in found if before and after and not {before, after} & {inside, other, *"*?+"})


def pattern_rules(rules: tuple[tuple[str, str], ...] = PATTERN_RULES) -> list[Rule]:
    return [Rule(len(rules) - k, verdict, f"pattern {k}", pattern, whole_tokens(pattern)) for k, (verdict, pattern) in enumerate(rules)]


class RuleIndex:
    """The rules by their rarest token over the URLs that they are to judge."""

    def __init__(self, rules: list[Rule]):
        self.rules = rules

    def keys(self, urls: DataFrame) -> dict[str, str]:
        """The rarest literal token of each rule, by name. Counts only tokens that rules hold, over all URLs."""
        known = sorted({t for r in self.rules for t in r.tokens})
        counted = urls.select(F.explode("_tokens").alias("token")).where(F.col("token").isin(known)).groupBy("token").count() if known else None
        n = {r["token"]: r["count"] for r in counted.collect()} if known else {}
        return {r.name: min(r.tokens, key=lambda t: (n.get(t, 0), t)) for r in self.rules if r.tokens}

    def candidates(self, urls: DataFrame) -> Column:
        """An array of the rules that share their key with a row's tokens, each as (order, verdict, name, pattern)."""
        keys = self.keys(urls)
        by_key: dict[str | None, list[Rule]] = {}
        for r in self.rules:
            by_key.setdefault(keys.get(r.name), []).append(r)

        def rows(some: list[Rule]) -> Column:
            return F.array(*[F.struct(F.lit(r.order).alias("order"), F.lit(r.verdict).alias("verdict"), F.lit(r.name).alias("name"), F.lit(r.pattern).alias("pattern")) for r in some])

        always = [rows(by_key.pop(None))] if None in by_key else []
        if not by_key:
            return always[0] if always else None
        index = F.create_map(*[c for k, some in sorted(by_key.items()) for c in (F.lit(k), rows(some))])
        found = F.flatten(F.array_compact(F.transform(F.array_intersect(F.array(*[F.lit(k) for k in sorted(by_key)]), "_tokens"), lambda t: F.try_element_at(index, t))))
        return F.concat(*always, found) if always else found


def judge(pages: DataFrame, host_rules=HOST_RULES, patterns=PATTERN_RULES, default: str = "allow") -> DataFrame:
    """page_id, host, path, rule, verdict for each row, with ``decided_by``: the name of the rule, host or pattern."""
    from_url = F.expr("CASE WHEN instr(url, '://') > 0 THEN substr(url, instr(url, '://') + 3) END")
    cut = pages.select("page_id", from_url.alias("_rest"))
    host = F.translate(F.coalesce(F.regexp_extract("_rest", r"^[^/?#]*", 0), F.lit("")), UPPER, LOWER)
    path = F.coalesce(F.regexp_extract("_rest", r"^[^/?#]*([^?#]*)", 1), F.lit(""))
    tail = F.coalesce(F.regexp_extract("_rest", r"(?s)^[^/?#]*[^?#]*(.*)", 1), F.lit(""))
    named = once(cut, "_u", F.struct(host.alias("host"), path.alias("path"), tail.alias("tail")))
    seen = named.select("page_id", F.col("_u.host").alias("host"), F.col("_u.path").alias("path"), F.concat("_u.host", "_u.path").alias("_bare"), F.translate(F.concat("_u.host", "_u.path", "_u.tail"), UPPER, LOWER).alias("_whole"))
    urls = once(seen, "_tokens", F.array_distinct(F.regexp_extract_all("_whole", F.lit(TOKEN), F.lit(0))))
    fits = RuleIndex([host_rule(*r) for r in host_rules]).candidates(urls)
    matches = RuleIndex(pattern_rules(patterns)).candidates(urls)

    def best(tried: Column, on: str) -> Column:
        return F.array_max(F.filter(tried, lambda r: F.call_function("rlike", F.col(on), r["pattern"])))

    judged = once(urls, "_fit", best(fits, "_bare")) if fits is not None else urls.withColumn("_fit", F.lit(None))
    found = F.when(F.col("_fit").isNull(), best(matches, "_whole")) if matches is not None else F.lit(None)
    out = once(judged, "_match", found)
    return out.select(
        "page_id",
        "host",
        "path",
        F.col("_fit.name").alias("rule"),
        F.coalesce(F.col("_fit.verdict"), F.col("_match.verdict"), F.lit(default)).alias("verdict"),
        F.coalesce(F.col("_fit.name"), F.col("_match.name")).alias("decided_by"),
    )


def _sql() -> str:
    q = lambda s: "'" + s.replace("'", "''") + "'"
    hosts = ", ".join(f"({q(v)}, {q(r.partition('/')[0])}, {q('/' + r.partition('/')[2])}, {q(r)})" for v, r in HOST_RULES)
    patterns = ", ".join(f"({k}, {q(v)}, {q(p)})" for k, (v, p) in enumerate(PATTERN_RULES))
    return rf"""
WITH cut AS (
  SELECT row_number() OVER () AS k, page_id, CASE WHEN instr(url, '://') > 0 THEN url[instr(url, '://') + 3:] END AS rest FROM pages
), u AS (
  SELECT k, page_id, translate(coalesce(regexp_extract(rest, '^[^/?#]*'), ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
    coalesce(regexp_extract(rest, '^[^/?#]*([^?#]*)', 1), '') AS path, coalesce(regexp_extract(rest, '(?s)^[^/?#]*[^?#]*(.*)', 1), '') AS tail FROM cut
), h(verdict, host, path, rule) AS (VALUES {hosts}), p(n, verdict, pattern) AS (VALUES {patterns}),
fit AS (
  SELECT k, arg_max(rule, length(rule)) AS rule, arg_max(verdict, length(rule)) AS verdict FROM u JOIN h ON (u.host = h.host OR ends_with(u.host, '.' || h.host)) AND starts_with(u.path, h.path) GROUP BY k
), m AS (
  SELECT k, arg_min(n, n) AS n, arg_min(verdict, n) AS verdict FROM u JOIN p ON regexp_matches(translate(u.host || u.path || u.tail, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), p.pattern) WHERE k NOT IN (SELECT k FROM fit) GROUP BY k
)
SELECT page_id, host, path, rule, coalesce(fit.verdict, m.verdict, 'allow') AS verdict, coalesce(rule, 'pattern ' || n) AS decided_by
FROM u LEFT JOIN fit USING (k) LEFT JOIN m USING (k)
"""


SQL = _sql()
