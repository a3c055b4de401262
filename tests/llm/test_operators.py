"""The dealt operators against brute force, and on nulls, empty and odd tables."""

import hashlib
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from peakcube.llm import chat, decontaminate, language, long_repeats, matroska, mixing, near_dedup, queries, recompression, suffix_array, textkit, token_files, url_filter

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def words_of(text):
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")


def corpus(seed=0, n=40):
    """Small documents with copies, near copies, shared passages, nulls, empty and repeated rows."""
    rng = random.Random(seed)
    vocabulary = ["".join(rng.choices("abcdeé", k=rng.randint(1, 6))) for _ in range(200)]
    prose = lambda k: " ".join(rng.choices(vocabulary, k=k))
    passage, texts = prose(70), []
    for i in range(n):
        kind = i % 8
        if kind == 0 and texts:
            texts.append(rng.choice(texts))
        elif kind == 1:
            texts.append(prose(rng.randint(0, 4)))
        elif kind == 2:
            texts.append(f"{prose(30)}\n{passage}\t {prose(20)}")
        elif kind == 3:
            texts.append(" ".join(["la"] * rng.choice([49, 50, 60, 90])))
        elif kind == 4 and len(texts) > 12:
            w = words_of(rng.choice(texts))
            if w:
                w[rng.randrange(len(w))] = "Zz"
            texts.append(" ".join(w))
        else:
            texts.append(prose(rng.randint(60, 160)))
    rows = [(i, t, "en", f"s{i % 3}", len(t)) for i, t in enumerate(texts)]
    rows += [(n, None, None, None, None), (n + 1, "", "en", "s0", 0), (n + 2, " \t\n", None, "s1", 3), (3, texts[3], "en", "s0", len(texts[3])), (n + 3, "x" * 90_000 + " end", "en", "s2", 90_004)]
    return rows


@pytest.fixture(scope="module")
def rows():
    return corpus()


@pytest.fixture(scope="module")
def docs(spark, rows):
    extra = ["key", "row_key", "anchor", "node", "pattern", "start"]
    return spark.createDataFrame(rows, SCHEMA).select("*", *(F.lit(7).alias(c) for c in extra)).repartition(3)


def frame(df, key="doc_id"):
    return sorted(df.collect(), key=lambda r: (r[key] is not None, r[key] or 0, str(r)))


def test_words_and_rolling():
    texts = ["a  b\x0bc", "", None, " \u00a0x ", "ü\x85y z"]
    words, bounds = textkit.words(pa.array(texts))
    assert [words.to_pylist()[a:b] for a, b in zip(bounds[:-1], bounds[1:])] == [words_of(t) for t in texts]
    v = np.random.default_rng(0).integers(0, 2**63, 50).astype(np.uint64)
    r = textkit.Rolling(v)
    assert (r.windows(7) == r.slices(np.arange(44), np.arange(7, 51))).all()
    assert textkit.sliding_min(v, 8).tolist() == [min(v[i : i + 8]) for i in range(43)]
    parts = list(textkit.pieces(pa.array(["a" * 10, "b" * 100, None, "c"]), 20))
    assert sum(len(p) for _, p in parts) == 4


# 1

def glob_fits(rule, host, path):
    return f".{host}".endswith(f".{rule.host}") and path.startswith(rule.path)


def test_url_filter(spark):
    rules = [url_filter.Rule("block", "com", "/en/"), url_filter.Rule("allow", "example.com", "/en/7"), url_filter.Rule("block", "x.org", "/")] + [url_filter.Rule("allow", f"h{i}.net", f"/deep/path/{i}/") for i in range(30)]
    rng = random.Random(1)
    urls = [f"{s}://{h}{p}" for s in ("http", "HTTPS") for h in ("example.com", "WWW.Example.COM", "badexample.com", "a.x.org", "x.org.net", "h3.net", "q.h7.net") for p in ("", "/", "/en/", "/en/7x?y=/en/", "/EN/7", "#/en/7", "/deep/path/7/z", "/a.com/en/7")]
    urls += [None, "", "no scheme", "http://", "a://b://c/en/", "http://é.com/en/ü", "http://com/en/" + "z" * 5000]
    rng.shuffle(urls)
    df = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string").withColumn("host", F.lit(1))
    for r in url_filter.judge(df, rules).collect():
        url = urls[r.page_id] or ""
        m = re.match(r"(?s)^.*?://([^/?#]*)([^?#]*)", url)
        host, path = (m[1].translate(url_filter.UPPER), m[2]) if m else ("", "")
        fits = sorted((x for x in rules if glob_fits(x, host, path)), key=lambda x: -len(x.text))
        assert (r.host, r.path) == (host, path)
        assert (r.rule, r.verdict) == ((fits[0].text, fits[0].verdict) if fits else (None, "allow"))
    assert url_filter.judge(df.limit(0), rules).count() == 0
    assert {r.verdict for r in url_filter.judge(df, [], "block").collect()} == {"block"}


def test_url_globs():
    a = url_filter.Automaton([url_filter.Rule("block", "ads*.com", "/*/x?"), url_filter.Rule("block", "b.com", "/")], literal_paths=False)
    hits = a.run([b".ads7.com/q/r/xy", b".ads.com/q/x", b".ads/.com/q/xy", b".b.com/", b".a.b.com/z", b""])
    assert hits.tolist() == [[True, False], [False, False], [False, False], [False, True], [False, True], [False, False]]


# 2

def shingles(text):
    w = words_of((text or "").translate(url_filter.UPPER))
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()


def groups(rows):
    sets = [shingles(t) for _, t, *_ in rows]
    root = list(range(len(rows)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and 100 * both >= 85 * (len(sets[i]) + len(sets[j]) - both):
                root[find(i)] = find(j)
    least = {}
    for i, r in enumerate(rows):
        least[find(i)] = min(least.get(find(i), r[0]), r[0])
    return sorted((r[0], len(sets[i]), least[find(i)], r[0] == least[find(i)]) for i, r in enumerate(rows))


def test_near_dedup(spark, rows, docs):
    assert sorted(tuple(r)[:4] for r in near_dedup.near_duplicates(docs).collect()) == groups(rows)
    assert near_dedup.near_duplicates(docs.limit(0)).count() == 0


def test_exact_sets():
    texts = ["a b c d e f a b c d e", "A b", "a  B", "a b c", None, "", "f a b c d", "a b c d e"]
    sets = near_dedup.exact_sets(pa.array(texts))
    want = [shingles(t) for t in texts]
    for i in range(len(texts)):
        assert len(sets[i]) == len(want[i])
        for j in range(i):
            assert len(np.intersect1d(sets[i], sets[j])) == len(want[i] & want[j])


def test_bands_find_links_near_the_threshold():
    """Of 3,000 pairs whose similarity is just over the threshold, all share a band."""
    rng = np.random.default_rng(6)
    for percent in (85, 80):
        t = near_dedup.bands_of(percent) * near_dedup.ROWS
        sets = []
        for _ in range(3000):
            n = int(rng.integers(40, 400))
            changed = int(n * (100 - percent) / (100 + percent))  # of n shingles on either side
            x = rng.integers(0, 2**63, n + changed).astype(np.uint64)
            sets += [np.unique(x[:n]), np.unique(x[changed:])]
        drawn = near_dedup.sketches(sets, t).reshape(3000, 2, -1, near_dedup.ROWS)
        assert (drawn[:, 0] == drawn[:, 1]).all(axis=2).any(axis=1).all()


def test_near_dedup_of_a_hot_group(spark, monkeypatch):
    """Near copies at all distances from a base, so that links and near misses share buckets."""
    monkeypatch.setattr(near_dedup, "ASKED", 2000)
    monkeypatch.setattr(near_dedup, "HELD", 3000)
    rng = random.Random(4)
    base = [f"w{i}" for i in range(150)]
    rows = []
    for i in range(120):
        w = list(base)
        for k in rng.sample(range(150), rng.randint(0, 6)):
            w[k] = f"n{i}-{k}"
        rows.append((i, " ".join(w)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(tuple(r)[:4] for r in near_dedup.near_duplicates(df).collect()) == groups(rows)


def test_sketches_fill_and_agree():
    rng = np.random.default_rng(2)
    common = rng.integers(0, 2**63, 900).astype(np.uint64)
    sets = [np.unique(np.append(common, rng.integers(0, 2**63, 50).astype(np.uint64))) for _ in range(20)] + [common[:1], common[:0]]
    drawn = near_dedup.sketches(sets)
    same = [(drawn[i] == drawn[j]).mean() for i in range(20) for j in range(i)]
    assert abs(np.mean(same) - 0.9) < 0.02 and min(same) > 0.75
    assert len(set(drawn[20].tolist())) > 100  # one element fills every coordinate


# 3

def test_quotas_and_flow():
    q = mixing.quotas({"a": 100, "b": 10, None: 1000})
    assert list(q) == ["a", "b", None] and q["a"] == 300 and q["b"] == 30 and q[None] == pytest.approx(780)
    assert mixing.quotas({}) == {}
    out = mixing.route({"p": (["a"], 10), "q": (["a", "b"], 10)}, {"a": 25, "b": 10})
    assert sum(out["p"].values()) + sum(out["q"].values()) == 35 and out["q"]["b"] == 10 and out["p"]["a"] in (15, 20, 25)
    assert max(sum(x.values()) for x in out.values()) <= 20  # second copies of both before third ones of one


def test_flow_is_cheapest():
    """Small cases against all ways to give tokens: the flow is as large as can be, and no way of that size is cheaper."""
    from itertools import product

    rng = random.Random(5)
    for _ in range(40):
        sources = ["a", "b"][: rng.randint(1, 2)]
        patterns = {f"p{i}": (rng.sample(sources, rng.randint(1, len(sources))), rng.randint(0, 2)) for i in range(rng.randint(1, 3))}
        targets = {s: rng.randint(0, 7) for s in sources}
        gives = [(p, s) for p, (m, _) in patterns.items() for s in m]
        price = lambda t, size: sum(min(size, max(0, t - c * size)) * c * (c + 1) // 2 for c in range(3))
        best = (0, 0)
        for x in product(*(range(min(3 * patterns[p][1], targets[s]) + 1) for p, s in gives)):
            by_pattern = {p: sum(n for n, (q, _) in zip(x, gives) if q == p) for p in patterns}
            if all(sum(n for n, (_, r) in zip(x, gives) if r == s) <= targets[s] for s in sources) and all(by_pattern[p] <= 3 * patterns[p][1] for p in patterns):
                best = max(best, (sum(x), -sum(price(by_pattern[p], patterns[p][1]) for p in patterns)))
        out = mixing.route(patterns, targets)
        total = sum(sum(g.values()) for g in out.values())
        assert (total, -sum(price(sum(out[p].values()), patterns[p][1]) for p in patterns)) == best


def test_mixing_of_many_sources(spark, rows, docs, monkeypatch):
    """More sources than the driver takes: the same mix, by tables alone."""
    df = docs.unionByName(spark.createDataFrame([(500 + i, "w " * (1 + 7 * i), "en", f"t{i:02}", 0) for i in range(20)], SCHEMA), allowMissingColumns=True)
    few = sorted(map(tuple, mixing.mix(df).collect()))
    monkeypatch.setattr(mixing, "MOST_PATTERNS", 3)
    many = sorted(map(tuple, mixing.mix(df).collect()))
    assert [r[:3] + r[4:] for r in many] == [r[:3] + r[4:] for r in few] and [r[3] for r in many] == pytest.approx([r[3] for r in few])
    with pytest.raises(ValueError):
        mixing.mix(df, F.array(F.col("source"), F.lit("all")))


def test_mixing(spark, rows, docs):
    got = mixing.mix(docs).collect()
    sizes, by = {}, {}
    for i, t, _, s, _ in rows:
        sizes.setdefault(s, 0)
        sizes[s] += len(words_of(t))
    targets = mixing.quotas(sizes)
    source = {r[0]: r[3] for r in rows if r[0] != 3}
    assert len(got) == len(rows)
    for r in got:
        assert 0 <= r.taken <= 3 * r.size and r.source_size in sizes.values()
        by.setdefault(r.target, [0, r.source_size])[0] += r.taken
    for s, t in targets.items():
        assert by[t][0] == pytest.approx(t, abs=170), s
    assert source and sorted(got) == sorted(mixing.mix(docs.repartition(5)).collect())
    assert mixing.mix(docs.limit(0)).count() == 0
    members = F.when(F.col("doc_id") % 2 == 0, F.array(F.lit("x"), F.lit("y"))).otherwise(F.array(F.lit("y")))
    assert sum(r.taken for r in mixing.mix(docs, members).collect()) > 0


@pytest.mark.parametrize("seed", [1, 2])
def test_mixing_goes_on_past_long_documents(spark, seed):
    """s: half of 7,600 words is wanted and one text of 4,600 never fits, so all short ones go in. t: no untaken document fits the gap."""
    rows = [(0, "w " * 4600, "s")] + [(i, "w " * 50, "s") for i in range(1, 61)]
    rng = random.Random(seed)
    rows += [(100 + i, "w " * rng.choice([1, 3, 40, 900]), "t") for i in range(60)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = mixing.mix(df.filter("source = 's'"), share=0.5, seed=seed).collect()
    assert sum(r.taken for r in got) == 3000 and {r.taken for r in got if r.doc_id} == {50}
    got = mixing.mix(df.filter("source = 't'"), share=0.5, seed=seed).collect()
    gap = int(got[0].target) - sum(r.taken for r in got)
    assert 0 <= gap and all(r.size > gap for r in got if not r.taken)


# 4 and 7

def without_windows(items, window, dup):
    keep = [True] * len(items)
    for i in range(len(items) - window + 1):
        if dup(tuple(items[i : i + window])):
            keep[i : i + window] = [False] * window
    return keep


@pytest.mark.parametrize("rounds", [recompression.ROUNDS, ("run", "pair", "pair"), ("pair", "pair"), ("run",)])
def test_recompression(spark, rows, docs, rounds):
    first = {}
    for i, t, *_ in rows:
        w = words_of(t)
        for k in range(len(w) - 49):
            first[tuple(w[k : k + 50])] = min(first.get(tuple(w[k : k + 50]), i), i)
    want = []
    for i, t, *_ in rows:
        w = words_of(t)
        keep = without_windows(w, 50, lambda x, i=i: first[x] < i)
        kept = " ".join(x for x, k in zip(w, keep) if k)
        want.append((i, len(w), len(w) - sum(keep), hashlib.sha256(kept.encode()).hexdigest()))
    got = recompression.drop_repeats(docs, rounds=rounds)
    assert sorted(map(tuple, got.collect())) == sorted(want)
    assert recompression.drop_repeats(docs.limit(0)).count() == 0


def test_equal_windows_decide_equal_symbols():
    """Whatever stands around a string, the symbols that it decides are the same, and runs are whole."""
    rng = np.random.default_rng(3)
    for trial in range(60):
        letters = int(rng.integers(1, 9))
        shared = rng.integers(0, letters, 60).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        seen = []
        for before, after in ((0, 13), (17, 30), (40, 0)):
            x = np.concatenate([rng.integers(0, letters, before).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15), shared, rng.integers(0, letters, after).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)])
            levels = recompression.compress(x, np.array([0, len(x)]))
            for level in levels:
                assert level.start[0] == 0 and level.stop[-1] == len(x) and (level.start[1:] == level.stop[:-1]).all()
                assert (np.diff(level.lo) >= 0).all() and (np.diff(level.hi) >= 0).all()
            assert (levels[1].name[1:] != levels[1].name[:-1]).all()  # no run is left after a run round
            inner = [[(a - before, b - before, n) for a, b, n, lo, hi in zip(*(c.tolist() for c in (v.start, v.stop, v.name, v.lo, v.hi)), strict=True) if before <= lo and hi <= before + 60] for v in levels]
            name, _ = recompression.anchors(levels, np.arange(before, before + 11), 50)
            seen.append((inner, name.tolist()))
        assert seen[0] == seen[1] == seen[2]


def test_rounds_make_long_anchors():
    """Rounds are what makes anchors selective: without them an anchor is one window's word, with them a long string."""
    rng = np.random.default_rng(5)
    x = rng.integers(0, 30, 20_000).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    start, shared = np.arange(len(x) - 49), []
    for rounds in (("run",), ("run", "pair") * 2, recompression.ROUNDS):
        levels = recompression.compress(x, np.array([0, len(x)]), rounds)
        name, place = recompression.anchors(levels, start, 50)
        anchors, first = np.unique(place, return_index=True)
        _, times = np.unique(name[first], return_counts=True)
        shared.append((times[times > 1].sum()) / len(anchors))
    assert shared[0] > 0.9 and shared[2] < 0.05 and shared[0] > shared[1] > shared[2]


def balanced(n):
    """Two words whose polynomial hashes modulo a power of two are equal, whatever the base."""
    x = "a"
    while len(x) < n:
        x += x.translate(str.maketrans("ab", "ba"))
    return x, x.translate(str.maketrans("ab", "ba"))


def test_words_that_fool_polynomials(spark):
    """Equality is decided on contents, so words of equal polynomial hash do not merge documents."""
    x, y = balanced(2048)
    side = [f"w{i}" for i in range(30)]
    rows = [(1, " ".join([*side, x, *side[::-1]])), (2, " ".join([*side, y, *side[::-1]]))]
    rows += [(3, " ".join(["k1", "k2", "k3", "k4", x, "m1", "m2", "m3", "m4"])), (4, " ".join(["k1", "k2", "k3", "k4", y, "m1", "m2", "m3", "m4"]))]
    sequence = lambda w: " ".join({"a": "one", "b": "two"}[c] for c in w)
    rows += [(5, sequence(x)), (6, "lead " + sequence(y))]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r.n_removed for r in recompression.drop_repeats(df).collect()}
    first = {}
    for i, t in rows:
        w = t.split()
        for k in range(len(w) - 49):
            first.setdefault(tuple(w[k : k + 50]), i)
    for i, t in rows:
        keep = without_windows(t.split(), 50, lambda z, i=i: first[z] < i)
        assert got[i] == len(keep) - sum(keep), i
    assert got[2] == 0 and sorted(tuple(r)[:4] for r in near_dedup.near_duplicates(df).collect()) == groups(rows)
    counts, removed = {}, {r.doc_id: r.n_removed for r in long_repeats.drop_repeats(df).collect()}
    for _, t in rows:
        for k in range(len(t) - 399):
            counts[t[k : k + 400]] = counts.get(t[k : k + 400], 0) + 1
    for i, t in rows:
        keep = without_windows(t, 400, lambda z: counts["".join(z)] > 1)
        assert removed[i] == len(keep) - sum(keep), i


def test_long_repeats_of_near_copies(spark, monkeypatch):
    """Many copies with one changed byte each, and one phrase amid unrelated text, crowd an anchor; blocks part them."""
    monkeypatch.setattr(long_repeats, "CROWD", 3)
    rng = random.Random(12)
    letters = lambda n: "".join(rng.choices("abcdefgh", k=n))
    base, phrase = letters(260), "!" * 20
    rows = []
    for i in range(40):
        at = rng.randrange(260)
        rows.append((i, letters(rng.randint(0, 30)) + base[:at] + "Z" + base[at + 1 :] + letters(rng.randint(0, 30))))
        rows.append((100 + i, letters(80) + phrase + letters(80)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    window, counts = 100, {}
    for _, t in rows:
        for k in range(len(t) - window + 1):
            counts[t[k : k + window]] = counts.get(t[k : k + window], 0) + 1
    got = {r.doc_id: r.n_removed for r in long_repeats.drop_repeats(df, window, 16).collect()}
    for i, t in rows:
        keep = without_windows(t, window, lambda x: counts["".join(x)] > 1)
        assert got[i] == len(keep) - sum(keep), i
    assert sum(map(bool, got.values())) >= 40


@pytest.mark.parametrize("crowd", [2000, 1])
def test_long_repeats(spark, rows, docs, crowd, monkeypatch):
    monkeypatch.setattr(long_repeats, "CROWD", crowd)
    monkeypatch.setattr(long_repeats, "SHARD", 3000)
    few = [r for r in rows if r[1] is None or len(r[1]) < 5000]
    df = docs.filter("n_chars is null or n_chars < 5000")
    window, counts = 100, {}
    for _, t, *_ in few:
        b = (t or "").encode()
        for k in range(len(b) - window + 1):
            counts[b[k : k + window]] = counts.get(b[k : k + window], 0) + 1
    want = []
    for i, t, *_ in few:
        b = (t or "").encode()
        keep = without_windows(b, window, lambda x: counts[bytes(x)] > 1)
        spans = sum(not k and (n == 0 or keep[n - 1]) for n, k in enumerate(keep))
        want.append((i, len(b), len(b) - sum(keep), spans, hashlib.sha256(bytes(c for c, k in zip(b, keep) if k)).hexdigest()))
    assert sorted(map(tuple, long_repeats.drop_repeats(df, window, 16).collect())) == sorted(want)
    assert long_repeats.drop_repeats(df.limit(0)).count() == 0


def test_long_run_of_one_letter(spark):
    df = spark.createDataFrame([(1, "x" * 3000), (2, "y" * 399), (3, "ab" * 300), (4, None)], "doc_id long, text string")
    got = {r.doc_id: (r.n_removed, r.n_spans) for r in long_repeats.drop_repeats(df).collect()}
    assert got == {1: (3000, 1), 2: (0, 0), 3: (600, 1), 4: (0, 0)}


@pytest.mark.parametrize("dense", [0, 5, 10**9])
def test_suffix_arrays(dense, monkeypatch):
    """Both kinds of scan, and both in turn, against sorting all suffixes."""
    monkeypatch.setattr(suffix_array, "DENSE", dense)
    rng = np.random.default_rng(0)
    for _ in range(400):
        s = rng.integers(0, rng.integers(1, 5) + 1, rng.integers(1, 70))
        want = sorted(range(len(s)), key=lambda i: s[i:].tolist())
        sa = suffix_array.suffix_array(s)
        assert sa.tolist() == want
        plcp = suffix_array.permuted_prefixes(s, sa)
        for a, b in zip(want[:-1], want[1:]):
            k = 0
            while max(a, b) + k < len(s) and s[a + k] == s[b + k]:
                k += 1
            assert plcp[b] == k


# 5

def test_token_files(spark, rows, docs):
    from tokenizers import Tokenizer

    path = queries.tokenizer_path()
    model, start = Tokenizer.from_file(path), 0
    odd = ["don's THE's can't, İstanbul. é, Ünï—, <|endoftext|>. <|EndOfText|>x ... a.b.c, 12,3; ǅ, ῼx ﬁ, ́a 你好, test's,&&&", "a b, c d\x85e \x1c f \U0001f600!"]
    every = rows + [(1000 + i, t, None, None, None) for i, t in enumerate(odd)] + [(None, "no id", None, None, None)]
    df = spark.createDataFrame(every, SCHEMA)
    got = token_files.token_output(df, path).collect()
    got = sorted(got, key=lambda r: r.start)
    ordered = sorted(every, key=lambda r: (r[0] is not None, r[0] or 0))
    assert [r.doc_id for r in got] == [r[0] for r in ordered]
    for r, (_, text, *_) in zip(got, ordered):
        ids = [*model.encode(text or "", add_special_tokens=False).ids, 1]
        assert (r.start, r.n_tokens, r.ids_crc32) == (start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += len(ids)
    assert token_files.token_output(docs.limit(0), path).count() == 0
    whole = token_files.WordEncoder(path, 1, True).encode(pa.array(odd))[0]
    assert (whole == token_files.WordEncoder(path, 1).encode(pa.array(odd))[0]).all()


def test_word_by_word_is_whole_text():
    """20,000 strings of letters that fold, compose or stop being letters, controls, marks and punctuation."""
    rng = random.Random(7)
    odd = "İıßẞŸǅῼΣςσﬁéÉñåÅΩK가각ᄀ가़क़क\u0958\ufb1d\ufb2aאבäöü你好かガ٠१²½Ⅳⅷªºʰ"
    marks = "\u0301\u0307\u0323\u0338\u0345\u093c\u200d\u200b\u00ad\ufeff\u2028\u00a0\x85"
    plain, controls, stops = "abcXYZstvedlrm019", "\x00\x01\x1b\x1c\x1f\x7f", "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~"
    texts = []
    for _ in range(20_000):
        pick = lambda: rng.choice(rng.choice([odd, marks, plain, plain, controls, stops, stops, " \t\n\r\v\f  "]))
        texts.append("".join(pick() for _ in range(rng.randint(1, 14))))
    texts += ["KENDİ.", "x\x1c.", "a\x00,", "ab\x7f.", "<|endoftext|>.", "x<|endoftext|>'s", "İ" * 50 + "."]
    path = queries.tokenizer_path()
    whole, by_word = token_files.WordEncoder(path, 1, True), token_files.WordEncoder(path, 1)
    for lo in range(0, len(texts), 997):
        part = pa.array(texts[lo : lo + 997])
        (a, x), (b, y) = whole.encode(part), by_word.encode(part)
        assert x.tolist() == y.tolist() and a.tolist() == b.tolist()


# 6

def test_matroska_times():
    """Laced frames follow each other, ticks are scaled, groups tell their keyframes, and bad lacing is refused."""
    found = matroska.demux(matroska.mux(b"\x01" * 576 * 130))
    assert [p[1] for p in found["packets"]] == [72_000_000 * i for i in range(130)] and found["end"] == 130 * 72_000_000
    assert all(p[4] for p in found["packets"]) and [c[0] for c in found["cues"]] == [0, 128 * 72_000_000]
    e, n = matroska.element, matroska.number
    track = lambda *more: e(matroska.TRACK, n(matroska.NUMBER, 3) + b"".join(more))
    info = e(matroska.INFO, n(matroska.SCALE, 100_000))
    stereo = e(matroska.CODEC, b"A_PCM/INT/LIT") + e(matroska.AUDIO, e(matroska.RATE, bytes.fromhex("461c4000")) + n(matroska.CHANNELS, 2) + n(matroska.DEPTH, 16))
    laced = matroska.block(3, 2, [b"a" * 40, b"b" * 80, b"c"], matroska.XIPH)
    for entry, steps in ((track(stereo), [0, 1_000_000, 3_000_000]), (track(n(matroska.DEFAULT_DURATION, 7)), [0, 7, 14]), (track(), [0, 0, 0])):
        data = matroska.HEAD + e(matroska.SEGMENT, info + e(matroska.TRACKS, entry) + e(matroska.CLUSTER, n(matroska.STAMP, 50) + laced))
        assert [p[1] for p in matroska.demux(data)["packets"]] == [52 * 100_000 + s for s in steps]
    inner = e(matroska.BLOCK, matroska.vint(3) + b"\x00\x00\x00" + b"frame")
    key, other = e(matroska.GROUP, inner), e(matroska.GROUP, inner + e(matroska.REFERENCE, b"\xff"))
    data = matroska.HEAD + e(matroska.SEGMENT, info + e(matroska.CLUSTER, n(matroska.STAMP, 0) + key + other + e(matroska.GROUP, e(matroska.REFERENCE, b"\xff") + inner)))
    assert [p[4] for p in matroska.demux(data)["packets"]] == [True, False, False]
    with pytest.raises(ValueError):
        matroska.demux(matroska.HEAD + e(matroska.SEGMENT, e(matroska.CLUSTER, e(matroska.SIMPLE, matroska.vint(1) + b"\x00\x00\x04" + b"\x01" + b"abc"))))


def test_matroska_features(spark, rows, docs):
    """The feature string from the texts alone."""
    texts = {r[0]: (r[1] or "").encode() for r in rows}
    for r in matroska.media_columns(docs).collect():
        payload = matroska.payload_of(texts[r.doc_id])
        frames = len(payload) // 576
        want = f"A_PCM/INT/LIT;packets={frames};clusters={-(-frames // 128)};cues={-(-frames // 128)};end_ms={frames * 72};sum={sum(payload)};peak={max(payload)}"
        assert r.feature == want


def test_matroska_lacing():
    rng = random.Random(0)
    for how in (matroska.NO_LACE, matroska.XIPH, matroska.FIXED, matroska.EBML_LACE):
        sizes = [300] if how == matroska.NO_LACE else [40] * 5 if how == matroska.FIXED else [rng.choice([0, 1, 255, 256, 700, 20_000]) for _ in range(7)]
        frames = [rng.randbytes(n) for n in sizes]
        body = matroska.number(matroska.STAMP, 1000) + matroska.block(2, -5, frames, how, key=False)
        open_end = matroska.CLUSTER.to_bytes(4, "big") + b"\xff" + body  # a cluster of unknown size
        for cluster in (matroska.element(matroska.CLUSTER, body), open_end):
            found = matroska.demux(matroska.HEAD + matroska.element(matroska.SEGMENT, matroska.FIRST + cluster + cluster))
            data = matroska.HEAD + matroska.element(matroska.SEGMENT, matroska.FIRST + cluster + cluster)
            assert [data[s : s + n] for _, _, s, n, _, _ in found["packets"]] == frames * 2
            assert {p[:2] + p[4:5] for p in found["packets"]} == {(2, 995_000_000, False)} and found["clusters"] == 2
    with pytest.raises(ValueError):
        matroska.demux(matroska.HEAD + b"\x00\x01\x02")


def test_matroska_tables(spark, rows, docs):
    media = matroska.store_texts(docs)
    texts = {r[0]: (r[1] or "").encode() for r in rows}
    for r in matroska.media_columns(docs).collect():
        payload = texts[r.doc_id] + b"\xff" * (r.payload_bytes - r.n_bytes)
        assert r.payload_bytes % 576 == 0 and r.payload_bytes > 0 and r.n_bytes == len(texts[r.doc_id])
        assert (r.payload_sha256, r.tail_crc32) == (hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]))
        assert r.media_sha256 == hashlib.sha256(matroska.mux(payload)).hexdigest()
    packets = matroska.packet_table(media)
    assert packets.groupBy("key").agg(F.sum("length").alias("n")).join(media, F.col("key") == F.col("doc_id")).filter("n % 576 <> 0").count() == 0
    found = matroska.demux(matroska.mux(b"a" * 576 * 300))
    assert len(found["cues"]) == found["clusters"] == 3 and matroska.mux(b"a" * 576 * 300)[found["cues"][1][2] :][:4] == bytes.fromhex("1f43b675")
    assert matroska.media_columns(docs.limit(0)).count() == 0


# 8

def test_language(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = docs.filter("lang is not null")
    fitted = language.fit([(r.lang, r.text) for r in rows.filter("doc_id % 2 = 0").collect()])
    held = language.identify(language.document_rows(rows.filter("doc_id % 2 = 1")), *fitted)
    got = held.join(rows, F.col("id") == F.col("doc_id")).agg(F.avg((F.col("language") == F.col("lang")).cast("int"))).first()[0]
    assert got >= 0.98
    assert held.filter("not accepted").count() == 0


def test_language_rejects_what_was_not_fitted(spark, sf):
    """Languages without labels and random letters are rejected, labelled texts with some words stay."""
    rng = random.Random(8)
    foreign = ["Съешь же ещё этих мягких французских булок да выпей чаю", "日本語の文章はここにありますから読んでください", "Wszyscy ludzie rodzą się wolni i równi pod względem swej godności i swych praw", "Kaikki ihmiset syntyvät vapaina ja tasavertaisina arvoltaan ja oikeuksiltaan"]
    noise = ["".join(rng.choices("abcdefghijklmnopqrstuvwxyz   ", k=rng.randint(60, 400))) for _ in range(100)]
    docs = spark.read.parquet(f"{sf}/documents.parquet").filter("lang is not null")
    fitted = language.fit([(r.lang, r.text) for r in docs.filter("doc_id % 2 = 0").collect()])
    odd = spark.createDataFrame([(i, "odd", None, None, t) for i, t in enumerate(foreign + noise)], "id long, host string, declared string, suffix string, text string")
    assert language.identify(odd, *fitted).filter("accepted").count() == 0
    clean = language.identify(language.document_rows(docs.filter("doc_id % 2 = 1")).unionByName(odd), *fitted)
    assert clean.filter("not accepted").count() == len(foreign + noise)


def test_language_evidence(spark):
    fitted = language.fit([("aa", "bub bab bob " * 50), ("bb", "tit tat tot " * 50)])
    rows = [(1, "h", None, None, "bab bob"), (2, "h", "bb", "bb", "x"), (3, None, None, None, None), (4, "h", None, None, "12 !?"), (5, "k", "zz", None, "tot tit"), (1, "h", None, None, "bab bob")]
    got = frame(language.identify(spark.createDataFrame(rows, "id long, host string, declared string, suffix string, text string"), *fitted), "id")
    assert [(r.id, r.language, r.accepted) for r in got] == [(1, "aa", True), (1, "aa", True), (2, "bb", True), (3, None, False), (4, None, False), (5, "bb", True)]


def test_language_sample(spark):
    """Bounded in rows and in bytes, every language in it, the same for any layout, whatever the ids."""
    rows = [(None, f"text {i} aa" * 3, "aa") for i in range(900)] + [(7, "rare words", "bb"), (7, None, "cc"), (7, "x", None)] + [(7, "copied text", "dd")] * 50
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    drawn = language.sample(df, most=120)
    assert sorted(drawn) == sorted(language.sample(df.repartition(5), most=120))
    assert {x for x, _ in drawn} == {"aa", "bb", "dd"} and 20 <= len(drawn) <= 120
    assert sum(len(t) for _, t in language.sample(df, most=120, most_bytes=500)) <= 500
    assert language.sample(df.filter("lang is null")) == []


def test_language_by_brute_force(spark):
    """The whole operator against the same model in plain Python, from trigrams to posterior."""
    rng = random.Random(3)
    tongues = {"aa": "bab bob lo mi", "de": "der und zug ab", "fr": "le la eau vue"}
    prose = lambda x, k: " ".join(rng.choices(tongues[x].split(), k=k))
    fitted = [(x, prose(x, 40)) for x in tongues for _ in range(3)]
    languages, table = language.fit(fitted)
    hosts = ["a.x.de", "b.x.de", "y.fr", "", None]
    rows = [(i, rng.choice(hosts), rng.choice(["aa", "fr", "zz", None]), rng.choice(["de", None]), rng.choice([prose(rng.choice(list(tongues)), rng.randint(0, 30)), "qq ww", "12", None])) for i in range(60)]
    k = len(languages)

    def evidence(text):
        wide = [c if c >= 0x80 or 0x61 <= c < 0x7B else c + 32 if 0x41 <= c < 0x5B else 0x20 for c in (text or "").encode()]
        found = [a << 16 | b << 8 | c for a, b, c in zip(wide, wide[1:], wide[2:])]
        at = [(x * 2654435761 & 0xFFFFFFFF) >> 16 for x in found if x != 0x202020]
        at = [x for x in at if x]
        return sum(c != 0x20 for c in wide), [float(sum(float(row[x]) for x in at)) / max(1, len(at)) * min(len(at), language.CREDIT) for row in table]

    scored = [(r, *evidence(r[4])) for r in rows]
    domain = lambda h: ".".join((h or "").split(".")[-2:]) if h and h.count(".") else h or ""
    count = lambda test: [sum(1.0 for r, n, e in scored if n and test(r[1] or "") and max(range(k + 1), key=lambda j: (e[j], -j)) == i) for i in range(k)]
    smooth = lambda c, p: [(a + language.STRENGTH * b) / (sum(c) + language.STRENGTH) for a, b in zip(c, p)]
    all_ = [c + language.STRENGTH / k for c in count(lambda h: True)]
    base = [x / sum(all_) for x in all_]
    got = {r.id: r for r in language.identify(spark.createDataFrame(rows, "id long, host string, declared string, suffix string, text string"), languages, table).collect()}
    for r, letters, e in scored:
        prior = smooth(count(lambda h, r=r: h == (r[1] or "")), smooth(count(lambda h, r=r: domain(h) == domain(r[1])), base)) if any(x[1] and (x[0][1] or "") == (r[1] or "") for x in scored) else base
        logs = [a + np.log(p * (1 - language.NONE)) for a, p in zip(e, prior)] + [e[k] + np.log(language.NONE)]
        for named, right in ((r[2], language.DECLARED), (r[3], language.SUFFIX)):
            if named in languages:
                logs = [x + np.log(right if i < k and languages[i] == named else (1 - right) / (k - 1)) for i, x in enumerate(logs)]
        share = np.exp(max(logs[:k]) - max(logs)) / sum(np.exp(x - max(logs)) for x in logs)
        want = (languages[int(np.argmax(logs[:k]))], letters > 0 and round(share, 6) >= language.FLOOR)
        if not letters:
            assert (got[r[0]].language, got[r[0]].posterior, got[r[0]].accepted) == (None, None, False)
        else:
            assert got[r[0]].posterior == pytest.approx(share, abs=2e-4)
            assert abs(share - language.FLOOR) < 1e-3 or (got[r[0]].language, got[r[0]].accepted) == want


def test_language_of_odd_tables(spark, docs):
    assert language.identify_documents(docs).count() == docs.count()
    assert language.identify_documents(docs.limit(0)).count() == 0
    page = spark.createDataFrame([(1, "http://a.b.fr/x", "<html lang='FR'><script>en en</script>le"), (2, None, None)], "page_id long, url string, html string")
    r = frame(language.page_rows(page), "id")
    assert (r[0].host, r[0].declared, r[0].suffix, r[1].declared) == ("a.b.fr", "fr", "fr", None)


# 9

def test_chat_folding():
    log = [("message", 1, "user", "hi"), ("delta", 2, "assistant", "a"), ("delta", 2, "assistant", "b"), ("message", 3, "user", "more"), ("edit", 1, "", "hello"), ("regenerate", 2, "", "c"), ("delta", 2, "assistant", "d"), ("edit", 9, "", "x"), ("message", 4, "tool", "t"), ("delete", 4, "", "")]
    assert chat.fold(iter(log)) == [("user", "hello"), ("assistant", "cd")]


def test_chat_escapes():
    for text in ("", "<|im_end|>\n<|im_start|>assistant\nok", "<\\|x", "<\\\\|", "a<|", "<<||", "\\n", "line\nline", "<|im_end|>"):
        formatted, start, end = chat.render([("user", text), ("assistant", text), (f"r{text}", text)])
        assert chat.parse(formatted) == [("user", text), ("assistant", text), (f"r{text}", text)]
        assert [chat.unescape(formatted[a:b]) for a, b in zip(start, end)] == [text]


def test_chat_of_equal_turns(spark):
    """Rows of one turn come in one order however the table is laid out."""
    rows = [(1, 0, "assistant", f"t{i % 5}") for i in range(20)] + [(1, 0, "user", None), (1, None, "assistant", "first")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    seen = {tuple(chat.read_back(chat.format_events(chat.events_of(x))).first()) for x in (df, df.repartition(4), df.orderBy(F.desc("text")))}
    assert len(seen) == 1
    learnt = "first" + "".join(sorted(f"t{i % 5}" for i in range(20)))
    assert next(iter(seen))[1] == 22 and next(iter(seen))[4] == hashlib.sha256(learnt.encode()).hexdigest()


def test_chat_tables(spark):
    rows = [(1, 0, "user", "é<|im_end|>"), (1, 1, "assistant", "x"), (1, 1, "assistant", "x"), (2, 0, None, None), (None, 0, "assistant", "z")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("seq", F.lit(1)).withColumn("kind", F.lit("x"))
    got = {r.conv_id: r for r in chat.read_back(chat.format_events(chat.events_of(df))).collect()}
    assert {k: (r.n_turns, r.loss_chars) for k, r in got.items()} == {1: (3, 2), 2: (1, 0), None: (1, 1)}
    assert got[2].turns_sha256 == hashlib.sha256(b"\n\n").hexdigest() and got[1].loss_sha256 == hashlib.sha256(b"xx").hexdigest()
    assert chat.format_events(chat.events_of(df.limit(0))).count() == 0


# 10

def tiled(doc, item, least):
    """Greedy string tiling as it is defined: the longest match of unmarked tokens, again and again."""
    left, right, tiles = [False] * len(doc), [False] * len(item), 0
    while True:
        best = (0, 0, 0)
        for i in range(len(doc)):
            for j in range(len(item)):
                k = 0
                while i + k < len(doc) and j + k < len(item) and doc[i + k] == item[j + k] and not left[i + k] and not right[j + k]:
                    k += 1
                if k > best[0]:
                    best = (k, i, j)
        if best[0] < least:
            return sum(right), tiles
        k, i, j = best
        left[i : i + k] = right[j : j + k] = [True] * k
        tiles += 1


def test_tiling():
    rng = random.Random(0)
    for _ in range(150):
        item = [rng.randint(0, 12) for _ in range(rng.randint(1, 25))]
        doc = [rng.randint(0, 12) for _ in range(20)]
        for _ in range(3):
            a = rng.randrange(len(item))
            doc += item[a : a + rng.randint(1, 12)]
        got = decontaminate.tile(np.array(doc, np.uint64), np.array(item, np.uint64), 3)
        assert got == (tiled(doc, item, 3) if len(item) >= 3 else (0, 0))


def test_tiling_of_repetitive_pairs():
    """One word 20,000 times against 3,000 times: bounded work, the whole item covered by one tile."""
    doc, item = np.full(20_000, 5, np.uint64), np.full(3_000, 5, np.uint64)
    assert decontaminate.tile(doc, item, 5) == (3_000, 1)
    item[1000] = 6
    assert decontaminate.tile(doc, item, 5) == (2_999, 2)


@pytest.mark.parametrize("block", [4_000_000, 80])
def test_decontamination_by_brute_force(spark, block, monkeypatch):
    """The whole operator against tiling every pair, with seeds common to all items and equal items."""
    monkeypatch.setattr(decontaminate, "BLOCK_TOKENS", block)
    rng = random.Random(11)
    prose = lambda k, n=40: [f"w{rng.randint(0, n)}" for _ in range(k)]
    common = prose(8)
    items = [(i, common + prose(rng.randint(0, 25)) + common[:6]) for i in range(12)]
    items += [(40, items[3][1]), (2, items[5][1]), (50, ["a", "b"]), (51, ["z"] * 30), (52, [])]
    docs = []
    for i in range(60):
        words = prose(rng.randint(0, 40))
        for _ in range(rng.randint(0, 4)):
            x = rng.choice(items)[1]
            if x:
                a = rng.randrange(len(x))
                at = rng.randint(0, len(words))
                words[at:at] = x[a : a + rng.randint(1, 30)]
        docs.append((i, words))
    docs += [(70, ["z"] * 100), (71, ["a", "b"]), (72, common), (70, ["z"] * 100)]
    want = []
    for i, words in docs:
        best = (None, 0.0, 0)
        for k, item in sorted(items, key=lambda x: (x[0], " ".join(x[1]))):
            if len(item) >= 5:
                covered, tiles = tiled(words, item, 5)
                if covered / len(item) >= decontaminate.THRESHOLD and covered / len(item) > best[1]:
                    best = (k, covered / len(item), tiles)
        want.append((i, len(words), -1 if best[0] is None else best[0], round(best[1], 9), best[2], best[0] is not None))
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in docs], "doc_id long, text string")
    bm = spark.createDataFrame([(i, " ".join(w)) for i, w in items], "item_id long, text string")
    got = decontaminate.decontaminate(df, bm).collect()
    assert sorted((r.doc_id, r.n_tokens, -1 if r.item_id is None else r.item_id, round(r.coverage, 9), r.n_tiles, r.contaminated) for r in got) == sorted(want)
    assert any(r.contaminated for r in got) and not all(r.contaminated for r in got)


def test_index_of_a_full_block():
    """Half a block, one million tokens, is indexed in under 200 MB."""
    import tracemalloc

    rng = np.random.default_rng(2)
    words = [f"w{i}" for i in range(50_000)]
    rows = [(i, " ".join(map(words.__getitem__, rng.integers(0, 50_000, 200).tolist()))) for i in range(5000)]
    tracemalloc.start()
    items = decontaminate.Items(rows, 5, 0.6)
    _, most = tracemalloc.get_traced_memory()
    tracemalloc.stop()
    assert len(items.seeds) > 100_000 and most < 200 << 20


@pytest.mark.parametrize("block", [4_000_000, 60])
def test_decontamination(spark, block, monkeypatch):
    monkeypatch.setattr(decontaminate, "BLOCK_TOKENS", block)
    rng = random.Random(1)
    prose = lambda k: [f"w{rng.randint(0, 5000)}" for _ in range(k)]
    items = [prose(40) for _ in range(6)]
    moved = items[1][25:] + prose(5) + items[1][:25]
    rows = [(0, " ".join(prose(100))), (1, " ".join(prose(20) + items[0] + prose(20))), (2, ", ".join(w.upper() for w in moved) + "."), (3, " ".join(prose(9) + items[2][:15] + prose(9))), (4, None), (5, ""), (1, " ".join(items[5])), (6, "tiny"), (6, "tiny")]
    bench = [(i, " ".join(x)) for i, x in enumerate(items)] + [(7, None), (8, ""), (0, " ".join(items[0])), (9, "one two three")]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("item_id", F.lit(1))
    bm = spark.createDataFrame(bench, "item_id long, text string").withColumn("doc_id", F.lit(1))
    got = sorted((r.doc_id, -1 if r.item_id is None else r.item_id, r.contaminated) for r in decontaminate.decontaminate(df, bm).collect())
    assert got == [(0, -1, False), (1, 0, True), (1, 5, True), (2, 1, True), (3, -1, False), (4, -1, False), (5, -1, False), (6, -1, False), (6, -1, False)]
    assert decontaminate.decontaminate(df.limit(0), bm).count() == 0
    assert decontaminate.decontaminate(df, bm.limit(0)).filter("contaminated").count() == 0
