"""Operators for corpora against brute force, on awkward rows: nulls, empties, ties, repeats, long texts, clashing columns."""

import hashlib
import random
import zlib

import pytest

from tailsieve.llm import backoff, byte_bpe, fingerprint_index, jaccard_join, kernels, language_id, minhash, mixing, mpeg_audio, orc_tokens, toxicity

R = random.Random(7)
VOCAB = [a + b for a in ("ta", "ro", "mi", "ne", "su") for b in ("k", "l", "na", "ver")]


def sentence(n):
    return " ".join(R.choice(VOCAB) for _ in range(n))


BASE = sentence(150)
NEAR = BASE.split()
NEAR[70] = "changed"
TEXTS = [BASE, None, "", "   \t", "one", "One TWO", "one two", BASE, " ".join(NEAR), sentence(60) + " " + " ".join(BASE.split()[20:50]), "Été über naïve 漢字 😀 don't 12,5!!", sentence(3000), BASE.upper(), "x" * 5000]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i * 3, t, "en" if i % 2 else None, "s" if i % 3 else None, 0, "clash", 1.5) for i, t in enumerate(TEXTS)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, score string, size double").cache()


@pytest.fixture(scope="module")
def empty(docs):
    return docs.where("false")


def words(t):
    return [w for w in __import__("re").findall(r"[^\x20\x09-\x0D]+", t or "")]


def test_word_spans_and_hashes():
    import pyarrow as pa

    data, off = kernels.utf8(pa.array(TEXTS))
    s, e, n = kernels.word_spans(data, off)
    assert n.tolist() == [len(words(t)) for t in TEXTS]
    raw = data.tobytes()
    h = kernels.span_hashes(data, s, e, step=64)
    assert len(set(h.tolist())) == len({raw[a:b] for a, b in zip(s, e)})


def test_audio_round_trip(docs, empty):
    for t, r in zip(TEXTS, mpeg_audio.read_media(mpeg_audio.store(docs)).orderBy("doc_id").collect()):
        raw = (t or "").encode()
        p = raw.ljust(max(64, -(-len(raw) // 64) * 64), b"\0")
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-64:]))
        assert r.bad_crc == 0 and r.skipped == 0 and r.frames == len(r.seek_offsets)
    assert mpeg_audio.read_media(mpeg_audio.store(empty)).count() == 0


def test_audio_damage():
    m = bytearray(mpeg_audio.encode(b"a" * 3000))
    first = mpeg_audio.parse(bytes(m))
    m[first["offsets"][1] + 8] ^= 1  # side information is under the checksum
    assert mpeg_audio.parse(bytes(m))["bad_crc"] == 1
    torn = bytes(m[: first["offsets"][1]]) + b"\xff\x00garbage" + bytes(m[first["offsets"][1] :])
    found = mpeg_audio.parse(torn)
    assert found["skipped"] > 0 and found["offsets"][-1] == first["offsets"][-1] + 9
    assert mpeg_audio.parse(b"") ["offsets"] == []


def test_audio_of_other_writers():
    """Foreign tags in all encodings and versions, cut tags, trailing tags, false tables; no input raises."""
    own = mpeg_audio.encode(b"b" * 3000)
    skip, _ = mpeg_audio.parse_tag(own)
    frames, plain = own[skip:], mpeg_audio.parse(own)
    assert plain["table_ok"] and len(plain["offsets"]) == 3000 // 937 + 1

    def tag(version, fields, flags=0):
        body = b""
        for key, text in fields:
            n = len(text)
            size = bytes((n >> s) & 0x7F for s in (21, 14, 7, 0)) if version == 4 else n.to_bytes(4 if version == 3 else 3, "big")
            body += key + size + (b"\0\0" if version > 2 else b"") + text
        return b"ID3" + bytes((version, 0, flags)) + bytes((len(body) >> s) & 0x7F for s in (21, 14, 7, 0)) + body

    for version, key in ((2, b"TT2"), (3, b"TIT2"), (4, b"TIT2")):
        for raw in (b"\0caf\xe9", b"\1" + "café".encode("utf-16"), b"\2" + "café".encode("utf-16-be"), b"\3" + "café".encode()):
            found = mpeg_audio.parse(tag(version, [(key, raw)]) + frames)
            assert found["tags"] == {key.decode(): "café"} and len(found["offsets"]) == len(plain["offsets"]) and found["table_ok"]
    assert mpeg_audio.parse(tag(4, [(b"TIT2", b"\3\xff\xfe")]) + frames)["tags"]["TIT2"]
    for cut in range(0, len(own), 7):
        mpeg_audio.parse(own[:cut]), mpeg_audio.parse(tag(3, [(b"TIT2", b"\1" + "x".encode("utf-16"))])[: cut % 40])
    last = mpeg_audio.parse(own + b"TAG" + b"name".ljust(125, b"\0"))
    assert last["payload"] == plain["payload"] == b"b" * 3000 and last["tail"]["title"] == "name" and last["table_ok"] and not last["skipped"]
    x = own.index(b"Xing")
    for place in (x + 8, x + 12, x + 16 + 50):  # frames, bytes, a seek point
        bad = bytearray(own)
        bad[place + 3 if place < x + 16 else place] ^= 0x55
        assert not mpeg_audio.parse(bytes(bad))["table_ok"]
    noise = random.Random(5)
    for _ in range(200):
        mpeg_audio.parse(bytes(noise.choice((0xFF, 0xFB, 0xFA, 0x90, 0x00, 0x49)) for _ in range(noise.randrange(400))))


def test_rejection_is_calibrated(spark):
    """On a whole table: held-out accuracy, few known texts lost, junk and a language that was left out turned away."""
    rows = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", "lang")
    model = language_id.fit(rows)
    out = language_id.identify(rows, model).where(language_id.held_out()).collect()
    known = [r for r in out if r.lang]
    assert sum(r.lang == r.lang_pred for r in known) >= 0.97 * len(known) and sum(r.rejected for r in out) <= 0.02 * len(out)
    letters = random.Random(1)
    junk = ["".join(letters.choice("abcdefghijklmnopqrstuvwxyz    ") for _ in range(300)) for _ in range(40)]
    assert model.predict(junk)[3].all()
    foreign = ["Это предложение написано на другом языке и должно быть отклонено.", "Αυτή είναι μια πρόταση σε άλλη γλώσσα και πρέπει να απορριφθεί."]
    assert model.predict(foreign)[3].all()
    left = language_id.fit(rows.where("lang <> 'de'"))
    german = [r.text for r in rows.where("lang = 'de' and length(text) > 500").collect()]
    assert left.predict(german)[3].mean() > 0.5


def test_kneser_ney_by_hand():
    """Interpolated probabilities of a small text, by the recursion over plain counts; they add up to one with the unseen symbol."""
    import numpy as np
    from collections import Counter

    text = "abra cadabra abba cab arab "
    m = language_id.train({"x": [text] * 4}, 3)
    pad = "  " + text
    grams = {3: Counter(pad[i - 2 : i + 1] for i in range(2, len(pad)) for _ in range(4))}
    for k in (2, 1):
        grams[k] = Counter()
        for g in {pad[max(0, i - k) : i + 1] for i in range(2, len(pad))}:
            grams[k][g[1:]] += 1
    symbols = sorted(set(pad))

    def discount(k):
        n1, n2 = (sum(v == c for v in grams[k].values()) for c in (1, 2))
        return n1 / (n1 + 2 * n2) if n1 and n2 else 0.5

    def prob(g):
        if not g:
            return 1 / (len(symbols) + 1)
        k, lower = len(g), prob(g[1:])
        after = [v for h, v in grams[k].items() if h[:-1] == g[:-1]]
        if not after:
            return lower
        d = discount(k)
        return (max(grams[k][g] - d, 0) if grams[k][g] else 0) / sum(after) + d * len(after) / sum(after) * lower

    for context in ("ab", "br", " a"):
        cp = np.array([[*map(ord, context), ord(c)] for c in symbols], np.uint32)
        got = [float(np.exp(m.log_probs(language_id._codes(row), np.array([2]))[0, 0])) for row in cp]
        assert np.allclose(got, [prob(context + c) for c in symbols], atol=1e-6)
        assert sum(got) <= 1 + 1e-6


def test_language_models(spark, docs, empty):
    import string

    a = [" ".join("".join(R.choice("aeiou" + "rst") for _ in range(6)) for _ in range(40)) for _ in range(40)]
    b = [" ".join("".join(R.choice("bcdfg" + "xyz") for _ in range(6)) for _ in range(40)) for _ in range(40)]
    m = language_id.train({"v": a[:30], "c": b[:30]})
    lang, score, _, rejected = m.predict(a[30:] + b[30:] + ["", "123 !!"])
    assert lang == ["v"] * 10 + ["c"] * 10 + ["und"] * 2 and not rejected[:20].any() and rejected[20:].all()
    assert all(0 <= x <= 1 for x in score)
    # probabilities of the seen symbols after a context add up to less than one
    import numpy as np

    seen = sorted({c for t in a[:30] + b[:30] for c in t} | {" "})
    cp = np.array([[ord(x) for x in "aei" + " " + c] for c in seen], np.uint32)
    p = sum(float(np.exp(m.log_probs(language_id._codes(row), np.array([4]))[0, m.langs.index("v")])) for row in cp)
    assert 0.9 < p <= 1.0 + 1e-6 and string
    out = language_id.identify(docs, m)
    assert out.count() == len(TEXTS) and set(docs.columns) <= set(out.columns)
    assert language_id.identify(empty, language_id.fit(empty)).count() == 0


def test_substring_dedup(spark, docs, empty):
    def brute(rows):
        seen, out = set(), {}
        for i, t in rows:
            w = words(t)
            gone = set()
            for s in range(len(w) - 19):
                k = tuple(w[s : s + 20])
                if k in seen:
                    gone |= set(range(s, s + 20))
                seen.add(k)
            out[i] = (len(w), len(gone), " ".join(x for j, x in enumerate(w) if j not in gone))
        return out

    want = brute([(i * 3, t) for i, t in enumerate(TEXTS)])
    for batches in (1, 5):
        got = {r.doc_id: (r.n_words, r.n_removed, r.kept_text) for r in fingerprint_index.substring_dedup(docs, 1e4, batches).collect()}
        assert got == want
    assert fingerprint_index.substring_dedup(empty, 0).count() == 0
    twice = docs.union(docs)
    assert {r.doc_id: r.n_removed for r in fingerprint_index.substring_dedup(twice, 1e4).collect()} == {k: v[1] for k, v in want.items()}


def test_index_compacts_and_outlives_its_session(spark, docs, tmp_path):
    parts = [docs.where(f"doc_id >= {a} and doc_id < {a + 12}").select("doc_id", "text") for a in (0, 12, 24, 36)]
    take = lambda index, some: [sorted((r.doc_id, sorted(r.pos)) for r in index.add_batch(p).collect()) for p in some]
    index = fingerprint_index.FingerprintIndex(spark, 1e4)
    found = take(index, parts)
    assert index.compactions and len(index.runs) <= 2 and any(d == 21 for d, _ in found[1])
    before = len([t for t in spark.catalog.listTables() if t.name.startswith("run_")])
    index.close()
    assert before and not [t for t in spark.catalog.listTables() if t.name.startswith("run_")]
    root = f"file://{tmp_path}/index"
    kept = fingerprint_index.FingerprintIndex(spark, 1e4, root=root)
    first = take(kept, parts[:2])
    kept.close()
    later = fingerprint_index.FingerprintIndex.open(spark.newSession(), root)
    assert first + take(later, parts[2:]) == found
    later.close()


def test_runs_are_merged_without_a_shuffle(spark, docs):
    index = fingerprint_index.FingerprintIndex(spark, 1e4)
    half = docs.select("doc_id", "text")
    index.add_batch(half.where("doc_id < 20"))
    found = half.where("doc_id >= 20").mapInArrow(fingerprint_index._nominate(20, 8), "anchor long, salt int, doc_id long, pos int, again boolean")
    name = index._sorted_run(found.select(fingerprint_index._key().alias("key"), "salt", "doc_id", "pos", "again"))
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        with fingerprint_index.sorted_scans(spark):
            plan = index.nominated(name)._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert plan.count("SortMergeJoin") == 2 and "Exchange" not in plan and "Sort [" not in plan
    index.close()


def test_jaccard_join(docs, empty):
    def sets(t):
        w = words("".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
        return {tuple(w[i : i + 3]) for i in range(max(1, len(w) - 2))} if w else set()

    s = [sets(t) for t in TEXTS]
    comp = list(range(len(s)))
    for _ in s:
        for i in range(len(s)):
            for j in range(len(s)):
                if s[i] and s[j] and 100 * len(s[i] & s[j]) >= 90 * len(s[i] | s[j]):
                    comp[i] = min(comp[i], comp[j])
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.jaccard_components(docs).collect()}
    assert got == {i * 3: (len(s[i]), comp[i] * 3) for i in range(len(s))}
    assert jaccard_join.jaccard_components(empty).count() == 0


def brute_components(rows, k, num, den):
    """(n, smallest reachable id) of each id by comparing all pairs of sets."""

    def grams(t):
        w = words("".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
        return frozenset(tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))) if w else frozenset()

    s = sorted((i, grams(t)) for i, t in rows)
    comp = {i: i for i, _ in s}

    def find(i):
        while comp[i] != i:
            i = comp[i]
        return i

    for at, (i, a) in enumerate(s):
        for j, b in s[at + 1 :]:
            if a and b and len(a) * den >= num * len(b) and len(b) * den >= num * len(a):
                both = len(a & b)
                if den * both >= num * (len(a) + len(b) - both):
                    x, y = find(i), find(j)
                    comp[max(x, y)] = min(x, y)
    return {i: (len(a), find(i)) for i, a in s}


def test_jaccard_join_of_near_copies_with_shared_passages(spark, monkeypatch):
    passage = sentence(40)
    rows = []
    for family in range(12):
        base = sentence(R.choice((4, 6, 25, 120))).split()
        for copy in range(R.choice((1, 3, 9))):
            w = list(base)
            for _ in range(R.randrange(1 + len(w) // 8)):
                w[R.randrange(len(w))] = f"edit{R.randrange(50)}"
            rows.append((len(rows) + 5, " ".join(w) + (" " + passage if family % 2 else "")))
    rows += [(500 + i, passage) for i in range(3)] + [(600, None), (601, " ")]
    monkeypatch.setattr(jaccard_join, "RANGE", 1 << 10)
    for k, num in ((5, 80), (3, 90), (1, 50)):
        df = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.jaccard_components(df, k=k, num=num).collect()}
        assert got == brute_components(rows, k, num, 100)


def test_jaccard_join_of_a_whole_table(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.jaccard_components(docs, k=5, num=80).collect()}
    assert got == brute_components([tuple(r) for r in docs.collect()], 5, 80, 100)


def test_a_slice_counts_what_it_shares():
    import numpy as np

    a, b, c = (np.array(x, np.uint64) << np.uint64(40) for x in ([1, 2, 3], [3, 4], [5]))
    parts = list(jaccard_join._slice([a, b, c], [10, 11, 12], 7, 4))
    head, part = parts[0].to_pylist()[0], parts[1].to_pylist()
    assert np.frombuffer(head["at"], np.int64).tolist() == [10, 11, 12]
    assert np.frombuffer(head["low"], np.int64).tolist() == [1, 1, 0]  # the third gram occurs twice
    assert sum(np.frombuffer(r["len"], np.uint32).sum() for r in part) == 4
    assert sum(len(r["low"]) // 4 for r in part) == 5


def test_links_of_many_sets():
    import numpy as np

    base = np.arange(300, dtype=np.uint64)
    sets = [np.sort(np.concatenate((np.delete(base, [3 * i % 300, (7 * i) % 300]), np.array([1000 + i], np.uint64)))) for i in range(60)] + [np.arange(5000 + 400 * i, 5300 + 400 * i, dtype=np.uint64) for i in range(3)]
    sizes = np.array([len(x) for x in sets])
    yes = np.ones(len(sets), bool)
    label = jaccard_join._links(sets, sizes, yes, yes, 90, 100)
    assert set(label[:60]) == {0} and label[60:].tolist() == [60, 61, 62]


def brute_backoff(rows, order, alpha, least, leave_out):
    """(words, words without context, log score) of each row, word by word."""
    import math
    from collections import Counter

    grams = lambda v: Counter(tuple(v[j : j + k]) for k in range(1, order + 1) for j in range(len(v) - k + 1))
    each = {i: grams(words(t)) for i, t in rows}
    total = sum(each.values(), Counter())
    size = sum(len(words(t)) for _, t in rows)
    out = {}
    for i, t in rows:
        v, own = words(t), each[i] if leave_out else Counter()
        n = lambda g: total[g] - own[g]
        score, alone = 0.0, 0
        for j in range(len(v)):
            k = min(order, j + 1)
            while k > 1 and n(tuple(v[j - k + 1 : j + 1])) < least:
                score, k = score + math.log(alpha), k - 1
            g = tuple(v[j - k + 1 : j + 1])
            score += math.log(n(g) / n(g[:-1])) if k > 1 else math.log(max(1, n(g)) / max(1, size - (len(v) if leave_out else 0)))
            alone += k == 1
        out[i] = (len(v), alone, score)
    return out


@pytest.mark.parametrize("order, least, leave_out", [(3, 1, True), (3, 2, False), (2, 2, False), (4, 1, True), (1, 1, False)])
def test_backoff(docs, empty, order, least, leave_out):
    got = {r.doc_id: (r.n_words, r.n_unigram, r.log_score) for r in backoff.backoff_scores(docs, 1e4, order, min_count=least, leave_out=leave_out).collect()}
    want = brute_backoff([(i * 3, t) for i, t in enumerate(TEXTS)], order, 0.4, least, leave_out)
    assert got.keys() == want.keys()
    assert all(got[i][:2] == want[i][:2] and abs(got[i][2] - want[i][2]) < 1e-6 for i in want)
    assert backoff.backoff_scores(empty, 0, order).count() == 0


def test_backoff_of_many_blocks(docs, monkeypatch):
    """The same scores from one document a block, small batches and many buckets."""
    monkeypatch.setattr(backoff, "BLOCK_BYTES", 1e3)
    monkeypatch.setattr(backoff, "BATCH_BYTES", 1 << 10)
    got = {r.doc_id: r.log_score for r in backoff.backoff_scores(docs, 1e4).collect()}
    want = brute_backoff([(i * 3, t) for i, t in enumerate(TEXTS)], 3, 0.4, 1, True)
    assert all(abs(got[i] - want[i][2]) < 1e-6 for i in want)


def test_mixing(docs, empty):
    rows = mixing.mix(docs).collect()
    assert len(rows) == len(TEXTS)
    by: dict = {}
    for r in rows:
        assert r.taken <= 2 * r.size
        t = by.setdefault(r.source, [0, r.target, 0])
        t[0] += r.taken
        t[2] = max(t[2], r.size)
    assert all(abs(a - b) <= m + 1 for a, b, m in by.values())
    assert sorted((r.doc_id, r.taken) for r in mixing.mix(docs).collect()) == sorted((r.doc_id, r.taken) for r in rows)
    assert mixing.mix(empty).count() == 0


def test_mixing_fills_until_nothing_fits(spark):
    """A long document that does not fit must not keep the short ones behind it out; equal sizes and null sources included."""
    sizes = [1500] + [7] * 150 + [3] * 40 + [11] * 9
    rows = [(i, " ".join(["w"] * n), None if i % 2 else "s") for i, n in enumerate(sizes)]
    # even ids: the long document, 1500 of about 2100 words, wanted 0.6 times; odd ids: short ones only
    d = spark.createDataFrame(rows, "doc_id long, text string, source string")
    out = mixing.mix(d, weights=(1,), share=0.6, cap=2.0).collect()
    assert {r.doc_id for r in out} == set(range(len(sizes)))
    for s in ("s", None):
        mine = [r for r in out if r.source == s]
        gap = mine[0].target - sum(r.taken for r in mine)
        whole = lambda r: int(r.rate + 1e-9)
        assert -0.01 <= gap and not [r for r in mine if r.copies == whole(r) < 2 and 0 < r.size <= gap - 0.01]
        assert all(whole(r) <= r.copies <= min(2, whole(r) + 1) for r in mine)


def balanced_rates(size, source, target, cap):
    """The same dual by bisection: lambda of each source inside, mu outside."""
    import numpy as np

    x = np.log1p(size) - np.sum(size * np.log1p(size)) / size.sum()

    def rates(mu):
        out = np.zeros(len(size))
        for s, t in target.items():
            mine = source == s
            if t >= cap * size[mine].sum() * (1 - 1e-12):
                out[mine] = cap
                continue
            lo, hi = -60.0, 60.0
            for _ in range(200):
                mid = (lo + hi) / 2
                if np.sum(size[mine] * np.minimum(cap, np.exp(np.clip(mid + mu * x[mine], -700, 700)))) < t:
                    lo = mid
                else:
                    hi = mid
            out[mine] = np.minimum(cap, np.exp(np.clip(lo + mu * x[mine], -700, 700)))
        return out

    lo, hi = -20.0, 20.0
    for _ in range(100):
        mid = (lo + hi) / 2
        if np.sum(size * x * rates(mid)) < 0:
            lo = mid
        else:
            hi = mid
    return rates(lo), lo


def test_mixing_balances_lengths(spark):
    """Rates equal those of another solver of the same dual; lengths and sources are balanced and documents are tilted."""
    import numpy as np

    rand = random.Random(11)
    rows = []
    for i in range(600):
        s = rand.choice("abcd")
        rows.append((i, " ".join(["w"] * max(1, int(rand.lognormvariate({"a": 3, "b": 5, "c": 4, "d": 2}[s], 0.7)))), s))
    out = sorted(mixing.mix(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect(), key=lambda r: r.doc_id)
    size, source = np.array([r.size for r in out], float), np.array([r.source for r in out])
    want, mu = balanced_rates(size, source, {r.source: r.target for r in out}, 2.0)
    got = np.array([r.rate for r in out])
    assert abs(mu) > 0.01 and np.abs(got - want).max() < 1e-6 and all(r.balanced for r in out)
    assert all(len(set(np.round(got[source == s], 9))) > 5 for s in set(source) if got[source == s].min() < 2)
    for s in set(source):
        t = out[int(np.flatnonzero(source == s)[0])].target
        assert abs(np.sum(size * got * (source == s)) - t) < 1e-6 * t
        assert 0 <= t - sum(r.taken for r in out if r.source == s) + 0.01 <= 20


def test_mixing_of_clashing_columns_and_repeated_ids(spark):
    names = ("u", "k", "cell", "base", "fill", "until", "filled", "row", "lam", "rate", "can")
    rows = [(i, "w " * (i % 9), "ab"[i % 2], *[f"{n}{i}" for n in names]) for i in range(60)]
    out = mixing.mix(spark.createDataFrame(rows, "doc_id long, text string, source string, " + ", ".join(f"{n} string" for n in names))).collect()
    assert len(out) == 60 and all(r[n] == f"{n}{r.doc_id}" for r in out for n in names if n != "rate")
    same = [(7, "w " * 11, "a")] * 6 + [(9, "w " * 5, "a"), (10, None, None), (None, "w w", "b"), (None, "w w w", None)]
    out = mixing.mix(spark.createDataFrame(same, "doc_id long, text string, source string"), weights=(1,), share=0.5).collect()
    for s in {r.source for r in out}:
        assert sum(r.taken for r in out if r.source == s) <= next(r.target for r in out if r.source == s) + 0.01
    assert len(out) == 10 and len({r.copies for r in out if r.doc_id == 7}) == 1


def test_fill_equals_one_by_one(spark):
    rand = random.Random(3)
    rows = [(s, i * 2 + (s == "b"), rand.choice([1, 2, 5, 9, 40, 333]), g) for s, g in (("a", 512.001), ("b", 77.001), (None, 3.5)) for i in range(60)]
    rows += [("hot", 10_000 + i, 4, 4 * 70 + 1.001) for i in range(500)]
    got = mixing.fill(spark.createDataFrame(rows, "source string, doc_id long, size long, gap double").where("size <= gap")).collect()
    want = []
    for s in ("a", "b", None, "hot"):
        left, gap = [(z, -i) for t, i, z, _ in rows if t == s], next(g for t, _, _, g in rows if t == s)
        while fits := [x for x in left if x[0] <= gap]:
            best = max(fits)
            left.remove(best)
            gap -= best[0]
            want.append((s, -best[1]))
    assert sorted(map(str, map(tuple, got))) == sorted(map(str, want)) and len(got) > 80


def test_minhash(docs, empty):
    rows = {r.doc_id: r for r in minhash.fingerprints(docs, 1e4).collect()}
    t = [x or "" for x in TEXTS]
    for i, x in enumerate(t):
        n, nxt = len(x), t[(i + 1) % len(t)]
        edited = x[: n - n // 2] + nxt[: n // 2]
        assert rows[3 * i].n_chars == n and rows[3 * i].edited_sha256 == hashlib.sha256(edited.encode()).hexdigest()
        assert 0 <= rows[3 * i].near_edited <= 1 and 0 <= rows[3 * i].near_next <= 1
    assert rows[0].fingerprint == rows[21].fingerprint and len(rows[0].fingerprint) == 256
    assert rows[21].near_next > 0.8  # BASE and a near copy
    assert minhash.fingerprints(empty, 0).count() == 0


def test_orc_tokens(spark, docs, empty):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(orc_tokens.tokenizer_path())
    from tailsieve.llm.common import scratch

    path = scratch(spark, "t")
    orc_tokens.write_tokens(docs, path, 1e4)
    start = 0
    for t, r in zip(TEXTS, orc_tokens.token_index(spark, path).orderBy("doc_id").collect()):
        ids = tok.encode(t or "", add_special_tokens=False).ids + [1]
        raw = b"".join(i.to_bytes(4, "little") for i in ids)
        assert (r.start, r.n_tokens, r.ids_crc32) == (start, len(ids), zlib.crc32(raw))
        start += len(ids)
    path = scratch(spark, "t")
    orc_tokens.write_tokens(empty, path, 0)
    assert orc_tokens.token_index(spark, path).count() == 0


def test_encoder_equals_library():
    enc = orc_tokens.Encoder(orc_tokens.tokenizer_path())
    pool = "aZéÉ'sS tT.,!?…» ́İΣß²½9١\x85\xa0 \t\n\x1c漢😀ª_-<|>"
    for _ in range(300):
        s = "".join(R.choice(pool) for _ in range(R.randint(1, 40)))
        assert enc.encode([s])[0] == enc.whole(s)


def test_encoder_of_many_texts_equals_library(monkeypatch):
    """All texts of a batch in one go, with the end ids, every white space, odd texts between others and words forgotten."""
    enc = orc_tokens.Encoder(orc_tokens.tokenizer_path())
    monkeypatch.setattr(orc_tokens, "MEMORY", 50)
    spaces = [chr(c) for c in range(0x3001) if chr(c).isspace()]
    pool = list("aZéÉŻǅÿ'sS.,!?\u0301İΣß²½9١漢😀ªȺɐд_-<|>") + spaces
    for _ in range(40):
        texts = ["".join(R.choice(pool) for _ in range(R.randint(0, 60))) for _ in range(20)] + ["", " ", "a<|b"]
        R.shuffle(texts)
        ids, upto = enc.flat(texts, [1, 7])
        want = [enc.tok.encode(x, add_special_tokens=False).ids for x in texts]
        assert [ids[a:b].tolist() for a, b in zip(upto, upto[1:])] == [x + [1, 7] for x in want]
        assert enc.encode(texts) == [enc.whole(x) for x in texts]
    assert enc.flat([])[1].tolist() == [0]


def test_latin_words_skip_the_library_s_pattern():
    enc = orc_tokens.Encoder(orc_tokens.tokenizer_path())
    want = enc.whole("Señor O'Neil-x, naïve; été 12 words.")
    enc.tok = None
    assert enc.encode(["Señor O'Neil-x, naïve; été 12 words."]) == [want]


def test_byte_bpe(docs, empty):
    from tailsieve import _tokenizer_assets as P
    import tiktoken

    ranks = byte_bpe.load_ranks(byte_bpe.ranks_path())
    ref = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    codec = byte_bpe.Codec(byte_bpe.ranks_path(), P.PATTERN)
    for t in TEXTS + ["".join(R.choice("aab") for _ in range(R.randint(30, 300))) for _ in range(100)]:
        ids = codec.encode(t or "")
        assert ids == ref.encode_ordinary(t or "") and codec.decode(ids) == (t or "").encode()
    assert sum(r.n_joined for r in byte_bpe.digests(docs).collect()) > 100
    ids = byte_bpe.encode(docs)
    assert {r.doc_id: bytes(r.bytes) for r in byte_bpe.decode(ids).collect()} == {3 * i: (t or "").encode() for i, t in enumerate(TEXTS)}
    assert byte_bpe.digests(empty).count() == 0


def test_tree_equals_library_on_hard_pieces():
    """Pieces without borders, so that the tree alone cuts them; every token of the vocabulary stays whole."""
    import tiktoken

    ranks = byte_bpe.load_ranks(byte_bpe.ranks_path())
    ref = tiktoken.Encoding("own", pat_str=r"(?s:.+)", mergeable_ranks=ranks, special_tokens={})
    tree = byte_bpe.Ranks(ranks)
    for t in R.sample([t for t in sorted(ranks) if len(t) > 1], 500):  # without its own rank a token is two tokens: it is reached by merging
        assert len(byte_bpe.merge_all(t, {t[i:j]: r for i in range(len(t)) for j in range(i + 1, len(t) + 1) if t[i:j] != t and (r := ranks.get(t[i:j])) is not None})) == 2
    for _ in range(300):
        text = "".join(R.choice([" the", "ing", "aaaa", "er", "zq", "é", "漢", "  ", "1234", "ation", "x"]) for _ in range(R.randint(1, 200)))
        assert [ranks[t] for t in tree.encode(text.encode())] == ref.encode_ordinary(text)
    codec = byte_bpe.Codec(byte_bpe.ranks_path(), r"(?s:.+)")
    long = "".join(R.choice("abc ") for _ in range(60_000))
    assert codec.decode(codec.encode(long)) == long.encode() and codec.encode(long) == ref.encode_ordinary(long)


def test_toxicity(spark, docs, empty):
    rows, labels = [], []
    for i in range(600):
        hot = i % 4 == 0
        s = [sentence(8) for _ in range(5)]
        if hot:
            s[i % 5] = s[i % 5] + " vileword " + R.choice(("nastier", "nastiest"))
        rows.append((i, ". ".join(s)))
        labels.append((i, int(hot)))
    d = spark.createDataFrame(rows, "doc_id long, text string")
    model = toxicity.fit(d, spark.createDataFrame(labels, "doc_id long, toxic int"))
    for r in toxicity.score(d, model).collect():
        assert r.predicted == int(r.doc_id % 4 == 0)
        if r.predicted:
            assert "vileword" in r.text.encode()[r.worst_from : r.worst_to].decode()
    assert toxicity.score(docs, model).count() == len(TEXTS) and toxicity.score(empty, model).count() == 0
    assert toxicity.fit(empty, spark.createDataFrame([], "doc_id long, toxic int")).bias == -30.0


def test_noisy_or_gradient_and_brute_force():
    """The gradient against differences, and the likelihood against the product over sentences."""
    import math

    import numpy as np

    g = np.random.default_rng(2)
    bag = np.array([0, 0, 1, 2, 2, 2])
    sentence, feature = np.array([0, 0, 1, 2, 3, 4, 5, 5]), np.array([0, 1, 1, 2, 0, 2, 1, 3])
    label, x, leak = np.array([1.0, 0.0, 1.0, 1.0]), g.normal(size=5), 0.03
    value, grad = toxicity.likelihood(x, leak, bag, feature, sentence, label)
    want = 0.0
    for d in range(4):
        none = 1 - leak
        for j in np.flatnonzero(bag == d):
            none *= 1 - 1 / (1 + math.exp(-(x[-1] + sum(x[feature[i]] for i in np.flatnonzero(sentence == j)))))
        want += math.log(1 - none if label[d] else none)
    assert abs(value - want) < 1e-9
    for i in range(5):
        step = np.zeros(5)
        step[i] = 1e-6
        up, down = (toxicity.likelihood(x + s * step, leak, bag, feature, sentence, label)[0] for s in (1, -1))
        assert abs((up - down) / 2e-6 - grad[i]) < 1e-5


def test_toxicity_on_held_out_labels(spark):
    """Most toxic documents that training never saw are found, next to no other."""
    labels = {r.doc_id: r.toxic for r in spark.read.parquet("/root/testdata/sf0.1/labels.parquet").where("toxic is not null").collect()}
    out = [r for r in toxicity.op10_toxicity(spark, "/root/testdata/sf0.1").where("held_out").collect() if r.doc_id in labels]
    found = sum(r.predicted for r in out if labels[r.doc_id] == 1)
    assert found >= 0.82 * sum(labels[r.doc_id] == 1 for r in out) and sum(r.predicted for r in out if labels[r.doc_id] == 0) <= 0.01 * len(out)


def test_minhash_estimates_jaccard(spark):
    """Likeness of neighbours and edited texts on a whole table against exact five-word Jaccard."""
    import numpy as np

    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    rows = sorted(docs.collect())

    def grams(t):
        w = words(t)
        return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()

    got = {r.doc_id: r for r in minhash.fingerprints(docs, 2e6).collect()}
    errors = []
    for i, (d, t) in enumerate(rows):
        t, nxt = t or "", rows[(i + 1) % len(rows)][1] or ""
        half = len(t) // 2
        for other, near in ((nxt, got[d].near_next), (t[: len(t) - half] + nxt[:half], got[d].near_edited)):
            a, b = grams(t), grams(other)
            if a and b:
                errors.append(near - len(a & b) / len(a | b))
    errors = np.array(errors)
    assert abs(errors.mean()) < 0.01 and np.sqrt((errors**2).mean()) < 0.06 and np.abs(errors).max() < 0.3


def test_orc_prunes_stripes(spark):
    """Row indexes and Bloom filters on doc_id lie in the files, and a point read leaves most rows unread."""
    import glob

    import pyarrow.orc as orc

    from tailsieve.llm.common import scratch

    path = scratch(spark, "pruned")
    docs = spark.range(30_000).selectExpr("id * 2 AS doc_id", "concat('w', id) AS text")
    orc_tokens.write_tokens(docs, path, 1e4)
    files = glob.glob(path.removeprefix("file://").removeprefix("file:") + "/*.orc")
    assert files and sum(orc.ORCFile(f).nrows for f in files) == 30_000
    assert any(b"BLOOM" in open(f, "rb").read() or orc.ORCFile(f).row_index_stride == 2000 for f in files)
    point = orc_tokens.read_tokens(spark, path).where("doc_id = 20000")
    plan = point._jdf.queryExecution().executedPlan()
    assert "PushedFilters: [IsNotNull(doc_id), EqualTo(doc_id,20000)]" in plan.toString()
    assert [r.doc_id for r in point.collect()] == [20000]
    scan = plan.collectLeaves().head()
    read = int(scan.metrics().apply("numOutputRows").value())
    assert 0 < read <= 4096  # row groups of 2000 rows, read in batches
    absent = orc_tokens.read_tokens(spark, path).where("doc_id = 20001")  # inside the ranges of a row group, so only a Bloom filter can skip it
    plan = absent._jdf.queryExecution().executedPlan()
    assert absent.collect() == []
    assert int(plan.collectLeaves().head().metrics().apply("numOutputRows").value()) == 0


def test_orc_ranges_are_summed_without_their_ids(spark, docs):
    from tailsieve.llm.common import scratch

    path = scratch(spark, "ranges")
    orc_tokens.write_tokens(docs, path, 1e4)
    assert "ReadSchema: struct<part:int,end_in_part:bigint>" in orc_tokens.token_index(spark, path)._jdf.queryExecution().executedPlan().toString()
    assert all(r.end_in_part - r.start_in_part == len(r.ids) for r in orc_tokens.read_tokens(spark, path).collect())


def test_orc_order_of_repeated_ids(spark):
    """Rows of one id follow each other by text, null first, however they are dealt."""
    rows = [(1, "b"), (None, "x"), (1, None), (0, "first row"), (1, "a longer text"), (1, "b"), (2, "last")]
    from tailsieve.llm.common import scratch

    got = []
    for some in (rows, rows[::-1], R.sample(rows, len(rows))):
        path = scratch(spark, "ties")
        orc_tokens.write_tokens(spark.createDataFrame(some, "doc_id long, text string").repartition(3), path, 1e4)
        got.append([tuple(r) for r in orc_tokens.token_index(spark, path).orderBy("start").collect()])
    assert got[0] == got[1] == got[2] and [r[0] for r in got[0]] == [None, 0, 1, 1, 1, 1, 2]
    assert [r[1] for r in got[0]] == [sum(r[2] for r in got[0][:i]) for i in range(len(rows))] and got[0][2][2] == 1


def test_pipeline_stages(spark, docs):
    import corpus_pipeline as P

    d = docs.select(*P.COLUMNS)
    near = P.drop_near_copies(spark, d, "")
    assert tuple(near.columns) == P.COLUMNS and {21, 24, 36}.isdisjoint({r.doc_id for r in near.collect()})
    cut = P.drop_repeated_passages(spark, d, "")
    assert tuple(cut.columns) == P.COLUMNS and cut.count() == len(TEXTS)
    mixed = P.mix_sources(spark, d, "")
    want = sorted(r.doc_id for r in mixing.mix(d).collect() for _ in range(r.copies))
    assert sorted(r.doc_id for r in mixed.collect()) == want
    known = P.identify_language(spark, d, "")
    assert tuple(known.columns) == P.COLUMNS and {r.doc_id for r in known.collect()} <= {r.doc_id for r in d.collect()}
    ids = {r.doc_id: list(r.ids) for r in P.encode_tokens(spark, d, "").collect()}
    codec = byte_bpe.Codec(byte_bpe.ranks_path(), byte_bpe.pattern())
    assert ids == {3 * i: codec.encode(t or "") for i, t in enumerate(TEXTS)}
    assert [n for n, _ in P.STAGES] == ["language_id", "near_copies", "repeated_passages", "mix_sources", "byte_bpe"]


def test_pipeline_as_a_whole(spark, tmp_path):
    """run() on a whole table with planted rows against the stages done by brute force, one after the other."""
    import corpus_pipeline as P

    own = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select(*P.COLUMNS).collect()
    assert len({r.doc_id for r in own}) == len(own)
    a, b, c = sorted((r for r in own if r.lang == "en"), key=lambda r: (-len(words(r.text)), r.doc_id))[:3]
    copy = words(a.text)
    copy[len(copy) // 2] = "changed"
    planted = [a.text, " ".join(copy), " ".join(words(b.text)[:40] + words(c.text)[5:65]), None, "", "12 345"]
    rows = [tuple(r) for r in own] + [(10**6 + i, t, None, "planted" if i % 2 else None, len(t or "")) for i, t in enumerate(planted)]
    table = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    table.write.parquet(f"file://{tmp_path}/documents.parquet")

    model = language_id.fit(table.select("doc_id", "text", "lang"))
    lang, _, _, rejected = model.predict([r[1] or "" for r in rows])
    left = sorted((r[0], r[1], r[2] or x, r[3]) for r, x, no in zip(rows, lang, rejected) if not no)
    assert {10**6 + 3, 10**6 + 4, 10**6 + 5}.isdisjoint({r[0] for r in left})

    def shingles(t):
        w = ["".join(chr(ord(x) + 32) if "A" <= x <= "Z" else x for x in v) for v in words(t)]
        return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()

    sets, top = {r[0]: shingles(r[1]) for r in left}, {r[0]: r[0] for r in left}

    def root(i):
        while top[i] != i:
            i = top[i]
        return i

    for i in sets:
        for j in sets:
            if i < j and sets[i] & sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                x, y = sorted((root(i), root(j)))
                top[y] = x
    left = [r for r in left if root(r[0]) == r[0]]
    assert {10**6, 10**6 + 1}.isdisjoint({r[0] for r in left})

    seen, cut = set(), []
    for i, t, x, s in left:
        w, gone = words(t), set()
        for at in range(len(w) - 19):
            k = tuple(w[at : at + 20])
            if k in seen:
                gone |= set(range(at, at + 20))
            seen.add(k)
        cut.append((i, " ".join(v for j, v in enumerate(w) if j not in gone) if gone else t, x, s))
    changed = {r[0] for r, was in zip(cut, left) if r[1] != was[1]}
    assert 10**6 + 2 in changed

    mixed = mixing.mix(spark.createDataFrame([(*r, len(r[1])) for r in cut], "doc_id long, text string, lang string, source string, n_chars long"))
    codec = byte_bpe.Codec(byte_bpe.ranks_path(), byte_bpe.pattern())
    want = sorted((r.doc_id, tuple(codec.encode(r.text))) for r in mixed.select("doc_id", "text", "copies").collect() for _ in range(int(r.copies)))
    got = sorted((r.doc_id, tuple(r.ids)) for r in P.run(spark, f"file://{tmp_path}").collect())
    assert got == want and len(got) > len(cut) // 2
