"""Operators against brute force on hard rows: nulls, empty texts, repeated ids, clashing columns, empty tables."""

import hashlib
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from copytrail.llm import chat_collapse, decontaminate, jaccard_join, quality_rules, source_mix, url_filter

SF = "/root/testdata/sf0.001"
HARD = [None, "", " \n\t ", "one", "a b c a b c a b c", "x y " * 40, "Line\nLine\n\nother\r\nLine", "é ü # $$ " + "w " * 60, "the cat sat on the mat " * 500, "A b\x1cc d\xa0e f\x85g h", "b c d e"]


def rows(spark, texts, more="_text string"):
    return spark.createDataFrame([(k, t, "clash") for k, t in enumerate(texts)], f"doc_id long, text string, {more}")


def test_statistics_equal_brute_force(spark):
    docs = rows(spark, HARD, "_s string").unionByName(spark.read.parquet(f"{SF}/documents.parquet").select(F.col("doc_id") + 1000, "text", F.col("lang").alias("_s")).toDF("doc_id", "text", "_s"))
    got = {r["doc_id"]: r for r in quality_rules.text_statistics(docs).collect()}
    for doc_id, text, _ in docs.collect():
        w = re.findall(r"[^\x20\x09-\x0D]+", text or "")
        n = Counter(zip(w, w[1:], w[2:], strict=False))
        covered = {i + k for i in range(len(w) - 2) for k in range(3) if n[tuple(w[i : i + 3])] > 1}
        lines = [x for x in (text or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        want = (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text or "")), len(lines) - len(set(lines)), len(covered))
        assert tuple(got[doc_id][c] for c in quality_rules.COUNTS) == want, text


def test_decision_list_learns_thresholds_and_emits_conditions(spark):
    rng = np.random.default_rng(1)
    x = rng.random((900, 2))
    bad = (x[:, 0] > 0.7) & (x[:, 1] <= 0.4)
    learned = quality_rules.DecisionList.learn(x, bad, ["words", "capitals"])
    assert (learned.rejects(x) == bad).mean() > 0.97
    df = spark.createDataFrame([(float(a), float(b)) for a, b in x], "words double, capitals double")
    by_spark = [r[0] > 0 for r in df.select(learned.as_column({"words": df["words"], "capitals": df["capitals"]})).collect()]
    assert by_spark == learned.rejects(x).tolist()


def test_quality_rules_with_labels_and_without(spark):
    docs, labels = spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet")
    judged = quality_rules.judge(docs, quality_rules.learn(docs, labels, least=2))
    kept = {r["doc_id"]: r["kept"] for r in judged.collect()}
    assert all(not (r["base_failed"] and r["kept"]) for r in judged.collect())
    assert quality_rules.keep_good(docs, quality_rules.DecisionList([], [])).columns == docs.columns
    none = quality_rules.learn(docs, labels.limit(0))
    assert none.rules == [] and quality_rules.judge(rows(spark, HARD), none).count() == len(HARD)
    assert quality_rules.judge(docs.limit(0), none).isEmpty() and len(kept) == 200


def _judged(text, items, n=13):
    words = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    w, hit, found = words(text), set(), set()
    for item_id, t in items:
        i = words(t)
        span = min(n, len(i))
        windows = {tuple(i[k : k + span]) for k in range(len(i) - span + 1)} if i else set()
        for k in range(len(w) - span + 1):
            if span and tuple(w[k : k + span]) in windows:
                hit |= set(range(k, k + span))
                found.add(str(item_id))
    ids = sorted(found)
    return len(w), len(hit), len(ids), hashlib.sha256(",".join(ids).encode()).hexdigest(), len(hit) > 0 and 20 * len(hit) >= len(w)


def test_decontamination_equals_brute_force(spark):
    passage = " ".join(f"w{k}" for k in range(20))
    items = [(1, passage), (2, "short item"), (3, None), (4, ""), (10, passage), (5, "Été CAT"), (6, "the the the the the the the the the the the the the the")]
    texts = [*HARD, f"x {passage} y", passage.upper(), " ".join(passage.split()[:12]), "w0 " + passage[3:], "a short, ITEM! short item", "été cat", "Été cat", "the " * 40, passage + " " + passage, "w19 " * 30 + passage]
    docs = rows(spark, texts, "words string").union(spark.createDataFrame([(0, "short item", "c"), (0, "nothing", "c"), (None, passage, "c"), (None, passage + " " + "z " * 400, "c"), (None, None, "c"), (None, "short", "c")], "doc_id long, text string, words string"))
    bench = spark.createDataFrame([(*i, "clash") for i in items], "item_id long, text string, diagonal string")
    got = sorted((str(r["doc_id"]), *tuple(r)[1:]) for r in decontaminate.judge(docs, bench).collect())
    want = sorted((str(d), *_judged(t, items)) for d, t, _ in docs.collect())
    assert got == want
    assert decontaminate.judge(docs.limit(0), bench).isEmpty()
    assert {r["n_hit"] for r in decontaminate.judge(docs, bench.limit(0)).collect()} == {0}
    asked = spark.createDataFrame([("q", "mat cat the"), ("r", "cat nowhere"), ("s", "w3 w9")], "query_id string, text string")
    near = {tuple(r) for r in decontaminate.near(docs.where("doc_id > 0"), asked, 6).collect()}
    assert (8, "q") in near and not any(q in ("r", "s") for _, q in near)
    assert any(q == "s" for _, q in decontaminate.near(docs.where("doc_id > 0"), asked, 7).collect())


def _components(texts, percent=85, width=4):
    sets = {}
    for k, t in texts.items():
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets[k] = {tuple(w[i : i + width]) for i in range(len(w) - width + 1)} or ({tuple(w)} if w else set())
    root = {k: k for k in sets}
    changed = True
    while changed:
        changed = False
        for a in sets:
            for b in sets:
                if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]) and root[a] != root[b]:
                    root[a] = root[b] = min(root[a], root[b])
                    changed = True
    return {k: (len(sets[k]), root[k]) for k in sets}


def test_jaccard_join_equals_brute_force(spark):
    rng = np.random.default_rng(5)
    base = [" ".join(f"w{x}" for x in rng.integers(0, 3000, 120)) for _ in range(6)]
    texts = list(HARD)
    for t in base:
        w = t.split()
        for k in (0, 0, 1, 1, 2, 3, 4, 4):
            v = list(w)
            for at in rng.choice(len(v), k, replace=False):
                v[at] = f"n{rng.integers(10**6)}"
            texts.append(" ".join(v))
        texts += [" ".join(w[:n]) for n in (117, 114, 111, 60)]
    docs = rows(spark, texts, "v string").repartition(5)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_join.join(docs).collect()}
    assert got == _components(dict(enumerate(texts)))
    again = jaccard_join.join(docs.limit(0))
    assert again.isEmpty() and again.columns[:3] == ["doc_id", "n_shingles", "component_id"]


def _near_copies(rng, members, words=90):
    """A group of near copies, most too far apart to be linked: some repeat changes of others, so that differences are shared too."""
    base = [f"w{x}" for x in rng.integers(0, 3000, words)]
    changes = [(int(rng.integers(words)), f"c{k}") for k in range(members // 6)]
    out = []
    for _ in range(members):
        w = list(base)
        for at, word in (changes[int(rng.integers(len(changes)))] for _ in range(int(rng.integers(0, 4)))):
            w[at] = word
        for at in rng.choice(words, int(rng.integers(0, 3)), replace=False):
            w[at] = f"n{rng.integers(10**9)}"
        out.append(" ".join(w[: int(rng.choice([words, words, words - 9]))]))
    return out


@pytest.mark.parametrize(("hot", "rounds", "percent", "width"), [(1, 4, 85, 4), (0, 1, 75, 3)])
def test_groups_too_far_apart_to_link_equal_brute_force(spark, monkeypatch, hot, rounds, percent, width):
    monkeypatch.setattr(jaccard_join, "HOT", hot)
    monkeypatch.setattr(jaccard_join, "CENTRE_ROUNDS", rounds)
    rng = np.random.default_rng(100 * hot + rounds)
    texts = [*_near_copies(rng, 70), *_near_copies(rng, 40, 40), *HARD]
    centres, around = [], jaccard_join.Join._around
    monkeypatch.setattr(jaccard_join.Join, "_around", lambda self, rows: centres.append(1) or around(self, rows))
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_join.join(rows(spark, texts).repartition(3), percent, width).collect()}
    assert centres and got == _components(dict(enumerate(texts)), percent, width)


def test_rows_without_ids_and_repeated_ids_link(spark):
    w = [f"w{k}" for k in range(60)]
    change = lambda *at: " ".join("x" + x if k in at else x for k, x in enumerate(w))
    # 1 and 3 are linked by rows without an id only; 7 stands on two texts; a row is repeated
    texts = [(1, change()), (None, change(30)), (None, change(30)), (3, change(30, 10)), (7, change(30, 10, 50)), (7, "other words here now"), (9, "other words here now"), (9, "other words here now"), (None, "alone without an id"), (None, None), (4, None)]
    df = spark.createDataFrame([(*t, "c") for t in texts], "doc_id long, text string, rid string").repartition(4)
    got = sorted((str(r["doc_id"]), r["n_shingles"], str(r["component_id"])) for r in jaccard_join.join(df).collect())
    keys = dict(enumerate(t for _, t in texts))
    of = _components(keys)
    least = {}
    for k, (doc_id, _) in enumerate(texts):
        if doc_id is not None:
            least[of[k][1]] = min(least.get(of[k][1], doc_id), doc_id)
    want = sorted((str(d), of[k][0], str(least.get(of[k][1]) if of[k][0] else d)) for k, (d, _) in enumerate(texts))
    assert got == want


def test_prefix_shares_as_many_as_promised():
    rng = np.random.default_rng(2)
    sketch = rng.integers(0, 50, 1 << jaccard_join.SKETCH_BITS)
    for _ in range(200):
        n = int(rng.integers(1, 200))
        a = np.unique(rng.integers(0, 2**63, n).astype(np.uint64))
        drop = int(len(a) * 0.14)
        b = np.unique(a[rng.permutation(len(a))[: max(1, len(a) - drop)]])
        if 100 * len(b) >= 85 * len(a):
            pa, _, one = jaccard_join.prefix(a, sketch)
            pb, _, other = jaccard_join.prefix(b, sketch)
            for m in range(1, min(len(pa) - one, len(pb) - other) + 2):
                assert len(np.intersect1d(pa[: one + m - 1], pb[: other + m - 1])) >= min(m, len(b))


@pytest.mark.parametrize(
    ("pattern", "tokens"),
    [(r"^blog\.[a-z0-9.-]+\.org/en/", ("blog", "org", "en")), (r"[?&]utm_source=feed(&|#|$)", ("utm", "source")), (r"/(a|b)/", ()), (r"/x+/", ()), (r"/a.b/", ()), (r"/[0-9]+\.html$", ("html",)), (r"/\d+/q/", ("q",)), (r"/a|b/", ()), (r"/ab{2}/c/", ("c",)), (r"/(x)?y/", ()), (r"[a-z]+foo/", ()), (r"a-?b/c/", ("c",)), (r"[/-]+foo/", ("foo",))],
)
def test_tokens_that_every_match_holds(pattern, tokens):
    assert url_filter.whole_tokens(pattern) == tokens


def test_urls_by_rules_alone(spark):
    urls = [None, "", "no scheme", "http://", "HTTP://WWW.Example.COM/en/x", "http://example.com/en/", "http://example.com/EN/", "http://xexample.com/en/", "https://a.net/es/1?ref=2", "https://a.net/esx", "http://a.org?utm_source=feed", "http://com", "http://com/", "http://a.com:80/en/", "a://b://c.com/", "http://m.a.org/casino/", "http://é.org/12.html", "http://blog.a.org/en/1.html"]
    pages = spark.createDataFrame([(k, u, "c") for k, u in enumerate(urls)], "page_id long, url string, host string")
    for r, u in zip(sorted(url_filter.judge(pages).collect()), urls, strict=True):
        rest = u.partition("://")[2] if u and "://" in u else ""
        host = re.sub("[A-Z]", lambda m: m[0].lower(), re.split("[/?#]", rest)[0])
        tail = rest[len(host) :]
        path = re.split("[?#]", tail)[0]
        fits = [(len(n), v, n) for v, n in url_filter.HOST_RULES if (host == n.partition("/")[0] or host.endswith("." + n.partition("/")[0])) and path.startswith("/" + n.partition("/")[2])]
        _, verdict, rule = max(fits, default=(0, None, None))
        whole = re.sub("[A-Z]", lambda m: m[0].lower(), host + tail)
        if not rule:
            verdict = next((v for v, p in url_filter.PATTERN_RULES if re.search(p, whole)), "allow")
        assert (r["host"], r["path"], r["rule"], r["verdict"]) == (host, path, rule, verdict), u
    assert url_filter.judge(pages.limit(0)).isEmpty()


def test_snapshots_collapse(spark):
    turns = [(1, 0, "u", "hi"), (1, 1, "a", "yo"), (2, 0, "u", "hi"), (2, 1, "a", "yo"), (2, 2, "u", "bye"), (3, 0, "u", "hi"), (3, 1, "a", "yo"), (3, 2, "u", "bye"), (4, 0, "u", None), (5, 0, None, None), (5, None, "s", "x"), (None, 0, "u", "hi"), (6, 0, "u", "hi"), (6, 0, "u", "hi")]
    df = spark.createDataFrame([(*t, "c") for t in turns], "conv_id long, turn long, role string, text string, rank string").repartition(3)
    for block in (1, 4096):
        got = {r["conv_id"]: (r["n_turns"], r["n_copies"]) for r in chat_collapse.collapse(df, block).collect()}
        assert got == {2: (3, 2), 4: (1, 1), 5: (2, 1), 6: (2, 1)}
    text = {r["conv_id"]: r["text"] for r in chat_collapse.collapse(df).collect()}
    assert text[5] == "<|s|>\nx\n<|end|>\n<||>\n\n<|end|>\n"
    assert chat_collapse.collapse(df.limit(0)).isEmpty()


def _drawn(docs, budget=source_mix.BUDGET):
    """Raking and the draw in plain Python: dictionaries in place of arrays, and rounds until nothing moves."""
    rows = []
    for d in docs:
        raw = (d["text"] or "").encode()
        size = max(len(raw), 1)
        topic = "table" if raw.count(b"|") / size > 0.02 else "lines" if raw.count(b"\n") / size > 0.01 else "prose"
        rows.append((d["doc_id"], ("?" if d["source"] is None else d["source"], "?" if d["lang"] is None else d["lang"], topic), len(re.findall(r"[^\x20\x09-\x0D]+", d["text"] or ""))))
    seen = Counter()
    for _, cell, n in rows:
        seen[cell] += n
    total, wanted = sum(seen.values()), dict(seen)
    for _ in range(3000):
        for at, power in enumerate((0.5, 0.5, 0.7)):
            had, now = Counter(), Counter()
            for cell in seen:
                had[cell[at]] += seen[cell] / total
                now[cell[at]] += wanted[cell] / total
            parts = {v: x**power for v, x in had.items() if x}
            wanted = {c: w * parts[c[at]] / sum(parts.values()) / now[c[at]] if w else 0.0 for c, w in wanted.items()}
    ratio = {c: wanted[c] / seen[c] if seen[c] else 1.0 for c in seen}
    low, high = 0.0, 1e9
    for _ in range(300):
        mid = (low + high) / 2
        low, high = (mid, high) if sum(seen[c] * min(1, mid * ratio[c]) for c in seen) < budget * total else (low, mid)
    out = []
    for doc_id, cell, n in rows:
        p = min(1, high * ratio[cell])
        u = int(hashlib.sha256(f"0:{'' if doc_id is None else doc_id}".encode()).hexdigest()[:13], 16) / 2**52
        out.append((str(doc_id), *cell, n, ratio[cell], p, u < p))
    return sorted(out)


def test_raking_and_draw_equal_brute_force(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "source", "lang", "text", F.lit("c").alias("topic"))
    odd = [(None, None, None, None, "c"), (None, "s", "en", "x y", "c"), (7, "s", "en", "x | y | z", "c"), (7, "s", "en", "x | y | z", "c"), (8, "", "en", "", "c"), (9, "s", "fr", "word\n" * 50_000, "c")]
    docs = docs.unionByName(spark.createDataFrame(odd, docs.schema))
    got = sorted((str(r["doc_id"]), r["source"], r["lang"], r["topic"], r["n_tokens"], r["weight"], r["probability"], r["kept"]) for r in source_mix.mix(docs).collect())
    want = _drawn(docs.collect())
    assert [(*g[:5], g[7]) for g in got] == [(*x[:5], x[7]) for x in want]
    assert np.allclose([g[5:7] for g in got], [x[5:7] for x in want], rtol=0, atol=1e-6)
    assert sorted(str(r["doc_id"]) for r in source_mix.sample(docs).collect()) == sorted(r[0] for r in got if r[-1])


def test_targets_that_cannot_be_met_are_reported():
    cells = [("a", "x", "p"), ("b", "y", "p")]
    with pytest.warns(UserWarning, match="targets"):
        assert source_mix.rake(cells, np.array([1.0, 1.0]), {"source": {"a": 0.9, "b": 0.1}, "lang": {"x": 0.5, "y": 0.5}}, most=50).error > 0.1


def test_raking_meets_targets_and_the_draw_its_budget(spark):
    cells = [(s, la, t) for s in "ab" for la in "xy" for t in "pq"]
    observed = np.array([100, 20, 30, 5, 900, 10, 60, 3.0])
    wanted = {"source": {"a": 0.5, "b": 0.5}, "lang": {"x": 0.6, "y": 0.4}, "topic": {"p": 0.7, "q": 0.3}}
    raked = source_mix.rake(cells, observed, wanted)
    for d, name in enumerate(source_mix.DIMENSIONS):
        for v, share in wanted[name].items():
            assert abs(sum(w for c, w in zip(cells, raked.wanted, strict=True) if c[d] == v) / observed.sum() - share) < 1e-6
    # odds ratios inside the table are those observed
    ratio = lambda m: m[0] * m[3] / (m[1] * m[2])
    assert abs(ratio(raked.wanted[:4]) / ratio(observed[:4]) - 1) < 1e-6
    assert abs((raked.observed * raked.probabilities(0.3)).sum() / observed.sum() - 0.3) < 1e-6
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    out = source_mix.mix(docs, budget=0.6).collect()
    assert len(out) == 1000 and 0.5 < sum(r["n_tokens"] * r["kept"] for r in out) / sum(r["n_tokens"] for r in out) < 0.7
    assert source_mix.sample(docs, budget=0.6).count() == sum(r["kept"] for r in out)
    hard = spark.createDataFrame([(1, None, None, None, "c"), (None, "x", "s", "en", "c"), (2, "", "s", None, "c")], "doc_id long, text string, source string, lang string, topic string")
    assert source_mix.mix(hard).count() == 3 and source_mix.mix(hard.limit(0)).isEmpty()
