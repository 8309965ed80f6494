"""The ten operators and the pipeline against brute force on a small fixture with nulls, ties, repeats and clashing columns."""

import collections
import hashlib
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

ABC = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, kept string, n_words long, score string, item_words string, block int"


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


def corpus():
    """Documents with exact and near copies, shared passages, runs of one character, markup of several languages, secrets."""
    rng = random.Random(11)
    vocabulary = ["".join(rng.choice("abcdefghijklmnop") for _ in range(rng.randint(2, 8))) for _ in range(400)] + ["écr", "über", "ñandú", "日本"]
    prose = lambda n: " ".join(rng.choice(vocabulary) for _ in range(n))
    passage, base = prose(60), prose(150)
    texts = [None, "", " \n\t ", "one", "a b c d", "x" * 5000, "ab" * 900, "| " * 400, prose(30) + "\n" + passage + "\n" + prose(20), passage + " " + prose(80)]
    texts += [base, base, base.upper(), base + " tail", base.replace(" ", "  ", 3)]
    for i in range(60):  # near copies, a large group
        w = base.split(" ")
        for _ in range(rng.randint(0, 4)):
            w[rng.randrange(len(w))] = f"edit{i}"
        texts.append(" ".join(w))
    texts += [prose(rng.randint(1, 300)) for _ in range(60)]
    texts += [prose(12) + ' password = "hunter2xyz" ' + prose(10), "key AKIA" + "ABCD1234" * 3 + " end", prose(60) + " é deadbeef" * 1 + "0123456789abcdef0123 " + prose(9), "API_KEY: 'abc' token:zzzzzzzz"]
    texts += [prose(40) + "\n" + "\n".join(["same line here"] * 12), prose(20) + "### " * 60, prose(5000)]
    rows = [(i * 3, t, rng.choice(["en", "fr", None]), rng.choice(["s0", "s1"]), len(t or ""), "no", 1, "s", "w", 2) for i, t in enumerate(texts)]
    return [*rows, rows[10]]  # a repeated row


ROWS = corpus()


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(ROWS, SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def test_byte_repeats(docs, none):
    from depmine.llm import byte_repeats

    for width in (100, 40):
        found = collections.Counter((r["doc_id"], r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in byte_repeats.deduplicated(docs, width).collect())
        seen, want = set(), collections.Counter()
        for doc_id, text, *_ in sorted(ROWS, key=lambda r: r[0]):
            b = (text or "").encode()
            gone = bytearray(len(b))
            for s in range(len(b) - width + 1):
                h = b[s : s + width]
                if h in seen:
                    gone[s : s + width] = b"\1" * width
                seen.add(h)
            kept = bytes(x for x, g in zip(b, gone, strict=True) if not g)
            want[doc_id, len(b), sum(gone), len(re.findall(b"\1+", bytes(gone))), hashlib.sha256(kept).hexdigest()] += 1
        assert found == want
    assert byte_repeats.deduplicated(none).count() == 0


def test_word_repeats(docs, none):
    from depmine.llm import word_repeats

    for width in (35, 8):
        count = collections.Counter(tuple(w[s : s + width]) for w in (words(r[1]) for r in ROWS) for s in range(len(w) - width + 1))
        want = collections.Counter()
        for doc_id, text, *_ in ROWS:
            w = words(text)
            gone = [False] * len(w)
            for s in range(len(w) - width + 1):
                if count[tuple(w[s : s + width])] > 1:
                    gone[s : s + width] = [True] * width
            kept = " ".join(x for x, g in zip(w, gone, strict=True) if not g)
            want[doc_id, len(w), sum(gone), hashlib.sha256(kept.encode()).hexdigest()] += 1
        found = collections.Counter((r["doc_id"], r["n_words"], r["n_removed"], r["kept_sha256"]) for r in word_repeats.deduplicated(docs, width).collect())
        assert found == want
    assert word_repeats.deduplicated(none).count() == 0


def test_suffix_automaton(docs):
    from depmine.llm.automaton import SuffixAutomaton, known_spans

    rng = random.Random(3)
    for _ in range(20):
        a, b = ([rng.randrange(4) for _ in range(60)] for _ in range(2))
        auto = SuffixAutomaton()
        for x in a:
            auto.extend(x)
        stats = auto.matching_statistics(b)
        for j, n in enumerate(stats):
            longest = max(k for k in range(j + 2) if k == 0 or any(a[i : i + k] == b[j + 1 - k : j + 1] for i in range(len(a) - k + 1)))
            assert n == longest
    reference = ROWS[9][1]
    found = {r["doc_id"]: r["spans"] for r in known_spans(docs, [reference], 35).collect()}
    french = docs.sparkSession.createDataFrame([(1, "a mot\u00a0: b c"), (1, "z z"), (1, "z z")], "doc_id long, text string")
    assert sorted(len(r["spans"]) for r in known_spans(french, ["x mot\u00a0: b"], 2).collect()) == [0, 0, 1]
    assert found[8 * 3] and found[9 * 3] == [(0, len(words(reference)))] or found[9 * 3][0]["start"] == 0
    assert not found[0]


def test_packing(docs, none):
    from depmine import _tokenizer_assets
    from tokenizers import Tokenizer

    from depmine.llm import packing

    path = _tokenizer_assets.path("word_bpe_49k.json")
    tok = Tokenizer.from_file(path)
    ids = collections.defaultdict(list)
    for doc_id, text, *_ in ROWS:
        ids[doc_id].append([*tok.encode(text or "", add_special_tokens=False).ids, 1])
    rows = packing.packed(docs, path).collect()
    by, sequences = collections.defaultdict(list), collections.defaultdict(list)
    for r in rows:
        own = ids[r["doc_id"]][0]
        piece = own[r["start"] : r["start"] + r["length"]]
        assert r["ids_crc32"] == zlib.crc32(np.array(piece, "<u4").tobytes()) and r["doc_tokens"] == len(own)
        by[r["doc_id"]].append((r["start"], r["length"]))
        sequences[r["sequence_id"]].append((r["offset"], r["length"]))
    for doc_id, own in ids.items():
        assert sum(n for _, n in by[doc_id]) == sum(map(len, own))
    padding = 0
    for pieces in sequences.values():
        at = 0
        for offset, n in sorted(pieces):
            assert offset == at
            at += n
        assert at <= 2048
        padding += 0 if at & (at - 1) == 0 else 2048 - at
    assert padding == 0
    assert packing.packed(none, path).count() == 0


def test_packing_limits():
    from depmine.llm.packing import Limits, pack

    rng = np.random.default_rng(0)
    tokens = rng.integers(1, 90, 300)
    loss = (tokens * rng.random(300)).astype(int)
    limits = Limits(100, 4, 60)
    used = collections.defaultdict(lambda: [0, 0, 0])
    for i, start, n, s, _ in pack(tokens, loss, limits, cut=False):
        assert start == 0 and n == tokens[i]
        used[s][0] += n
        used[s][1] += 1
        used[s][2] += int(loss[i])
    assert all(t <= 100 and k <= 4 and m <= 60 or k == 1 for t, k, m in used.values())
    assert len(used) <= 1.25 * max(tokens.sum() / 100, 300 / 4, loss.sum() / 60)


def test_secret_scan(docs, none):
    from depmine.llm import secret_scan

    assign = re.compile(r"""(?:(?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII)
    field = secret_scan.train(docs)
    out = {r["doc_id"]: r for r in secret_scan.scan(docs, field).collect()}
    for doc_id, text, *_ in ROWS:
        t = text or ""
        base = [(m.start(), 0, m.end()) for m in assign.finditer(t) if len(m[1]) >= 6] + [(m.start(), 1, m.end()) for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m[0]) >= 20] + [(m.start(), 2, m.end()) for m in re.finditer("[0-9a-f]+", t) if len(m[0]) >= 24]
        line = ",".join(f"{secret_scan.KINDS[k]}:{s}:{e}" for s, k, e in sorted(base))
        r = out[doc_id]
        assert r["base_sha256"] == hashlib.sha256(line.encode()).hexdigest()
        assert all(x in r["spans"].split(",") for x in line.split(",") if x)
    assert sum(r["n_assign"] + r["n_access"] + r["n_hex"] for r in out.values()) == 5
    masked = {r["doc_id"]: r for r in secret_scan.masked(docs, field).collect()}
    assert masked[0]["text"] is None and all("hunter2xyz" not in (r["text"] or "") for r in masked.values())
    assert secret_scan.scan(none, secret_scan.train(none)).count() == 0 and secret_scan.masked(none, None).columns == none.columns


def test_secret_field_finds_unlabelled_secrets(docs):
    """Precision and recall of the field's own spans, on forms of secrets and texts that it was not trained on."""
    from depmine.llm import secret_scan

    rng = random.Random(8)
    field = secret_scan.train(docs.where("doc_id % 2 = 0"))
    alnum = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
    draw = lambda n, chars=alnum: "".join(rng.choice(chars) for _ in range(n))
    forms = [lambda: "AIza" + draw(35), lambda: f"xoxb-{draw(12, '0123456789')}-{draw(24)}", lambda: f"sk_live_{draw(24)}", lambda: draw(40, alnum + "/+"), lambda: f"{draw(24)}.{draw(6)}.{draw(27, alnum + '_-')}", lambda: draw(32, "0123456789ABCDEF")]
    plain = [r[1] for r in ROWS if r[0] % 2 and len(words(r[1])) > 60]
    found = planted = right = added = 0
    texts, places = [], []
    for i in range(300):
        w = rng.choice(plain).split()
        secret = rng.choice(forms)()
        at = rng.randrange(len(w))
        texts.append(" ".join([*w[:at], rng.choice(["", "", "the key is", "use"]), secret, *w[at:]]))
        places.append((texts[-1].index(secret), texts[-1].index(secret) + len(secret)))
    clean = [" ".join([*words(t), f"{draw(5).lower()}.{i}@mail{i % 9}.example.com", f"https://a.example.com/{i}/{draw(6).lower()}", "2024-05-01T10:00:00Z", "12345678901234567890"]) for i, t in enumerate(plain)]
    for spans, place in zip(secret_scan.scanned([t.encode() for t in texts + clean], field), [*places, *[None] * len(clean)], strict=True):
        own = [(s, e) for s, kind, e, _ in spans if kind == 3]
        planted += place is not None
        found += place is not None and any(s <= place[0] and e >= place[1] for s, e in own)
        added += len(own)
        right += sum(place is not None and s < place[1] and e > place[0] for s, e in own)
    assert found >= 0.85 * planted and right >= 0.95 * added


def test_viterbi_is_exact():
    from depmine.llm.secret_scan import N_FEATURES, Field

    rng = np.random.default_rng(1)
    for _ in range(30):
        move, start = rng.normal(0, 1, (3, 3)), rng.normal(0, 1, 3)
        move[0, 2] = start[2] = -1e6
        f = Field(rng.normal(0, 2, (N_FEATURES + 1, 3)).astype(np.float32), move, start)
        f.emit[-1, 0] += 4
        x = (rng.random((25, N_FEATURES)) < 0.1).astype(np.float32)
        first = np.array([0, 0, 9, 25])
        e, tags = f.emissions(x), f.tags(x, first)
        for a, b in ((0, 9), (9, 25)):
            best, back = e[a] + start, []
            for i in range(a + 1, b):
                s = best[:, None] + move
                back.append(s.argmax(0))
                best = s.max(0) + e[i]
            path = [int(best.argmax())]
            for k in back[::-1]:
                path.append(int(k[path[-1]]))
            assert path[::-1] == tags[a:b].tolist()


def test_quality_rules(docs, none):
    from depmine.llm import quality_rules

    m = quality_rules.measure(docs, "lang", "source")
    found = {r["doc_id"]: r for r in quality_rules.judge(m, least=5).collect()}
    for doc_id, text, *_ in ROWS:
        t, w = text or "", words(text)
        lines = [x for x in t.split("\n") if words(x)]
        grams = collections.Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
        repeat = {j for i in range(len(w) - 2) if grams[tuple(w[i : i + 3])] > 1 for j in (i, i + 1, i + 2)}
        r = found[doc_id]
        assert [r[c] for c in quality_rules.MEASURES] == [len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), len(lines), len(lines) - len(set(lines)), len(repeat)]
        assert r["base_failed"] == (len(w) < 50 or 2 * len(repeat) > len(w))
        assert not (r["base_failed"] and r["kept"])
    assert quality_rules.judge(quality_rules.measure(none, "lang", "source")).count() == 0
    kept = quality_rules.accepted(docs, least=5)
    assert kept.columns == docs.columns and 0 < kept.count() < docs.count()


def quality_measures(groups):
    """Rows of measures that pass the base rules: (lang, source, documents, symbols in 100 words) for each group."""
    plain = [(lang, source, 100, 480 + 5 * (i % 8), symbols, 10, 0, 0) for lang, source, n, symbols in groups for i in range(n)]
    return [(i, *row) for i, row in enumerate(plain)]


MEASURED = "doc_id long, lang string, source string, n_words long, word_chars long, n_symbols long, n_lines long, n_dup_lines long, n_repeat_words long"


def test_quality_rules_rare_language(spark):
    """With the default ``least``: a language, or null, of too few documents is judged by the whole corpus."""
    from depmine.llm import quality_rules as q

    rows = quality_measures([("en", "s0", 40, 0), ("en", "s1", 3, 0), ("en", "s1", 2, 150), ("xx", "s0", 12, 0), ("xx", "s0", 2, 150), ("xx", None, 1, 90), (None, "s2", 3, 0), (None, None, 1, 120)])
    few = [r for r in rows if r[1] in ("xx", None)]
    for some in (rows, few):  # also a corpus that is smaller than ``least`` itself
        rates = sorted(r[5] / r[3] for r in some)
        q1, q2, q3 = (rates[-(-len(rates) * i // 4) - 1] for i in (1, 2, 3))
        assert 8 * max(q3 - q1, 0.05) < 0.9
        want = {r[0]: r[5] / r[3] <= q2 + 8 * max(q3 - q1, 0.05) for r in some}
        assert {r["doc_id"]: r["kept"] for r in q.judge(spark.createDataFrame(some, MEASURED)).collect()} == want
        assert not all(want.values())


def test_quality_rules_own_fences(spark):
    """Each ratio decides by itself; a source or null language full of junk does not raise its own limits."""
    from depmine.llm import quality_rules as q

    rows = quality_measures([("en", "s0", 200, 0), ("en", "junk", 12, 0), ("en", "junk", 28, 150), (None, "s0", 14, 0), (None, "s0", 26, 150)])
    clean = [100, 500, 0, 10, 0, 0]
    odd = [[100, 500, 33, 10, 0, 0], [100, 700, 0, 10, 0, 0], [100, 500, 0, 10, 4, 0], [100, 500, 0, 10, 0, 40]]
    fine = [[100, 500, 5, 10, 0, 0], [100, 600, 0, 10, 0, 0], [100, 500, 0, 10, 3, 0], [100, 500, 0, 10, 0, 25]]
    some = [(1000 + i, "en", "s0", *x) for i, x in enumerate([clean, *odd, *fine])]
    kept = {r["doc_id"]: r["kept"] for r in q.judge(spark.createDataFrame([*rows, *some], MEASURED)).collect()}
    assert {i: kept[i] for i, *_ in rows} == {r[0]: r[5] == 0 for r in rows}
    assert [kept[1000 + i] for i in range(9)] == [True, *[False] * 4, *[True] * 4]


def test_quantile_sketch_merges(spark):
    from depmine.llm import quality_rules as q

    rng = random.Random(2)
    rows = [(i, "en", 100 + rng.randrange(400), 1000 + rng.randrange(9000), rng.randrange(60), 10, rng.randrange(5), rng.randrange(50)) for i in range(500)]
    m = spark.createDataFrame(rows, "doc_id long, lang string, n_words long, word_chars long, n_symbols long, n_lines long, n_dup_lines long, n_repeat_words long")
    halves = q.sketch(m.where("doc_id % 2 = 0"), ["lang"]).unionByName(q.sketch(m.where("doc_id % 2 = 1"), ["lang"])).groupBy("lang", "ratio", "bucket").agg(F.sum("n").alias("n"))
    whole = {r["ratio"]: r for r in q.quartiles(q.sketch(m, ["lang"]), ["lang"]).collect()}
    assert {r["ratio"]: r for r in q.quartiles(halves, ["lang"]).collect()} == whole
    exact = np.quantile([r[3] / r[2] for r in rows], 0.5, method="inverted_cdf")
    assert abs(whole["length"]["q2"] - exact) <= 0.05 * exact


def test_quality_model(spark, docs, none):
    from depmine.llm import quality_model as q

    rng = random.Random(4)
    good = [" ".join(rng.choice(["the", "cat", "sat", "on", "mats"]) for _ in range(60)) for _ in range(40)]
    bad = [" ".join(rng.choice(["BUY!!", "NOW!!", "###", "$$$"]) for _ in range(60)) for _ in range(40)]
    model = q.fit([t.encode() for t in good[:30] + bad[:30]], np.array([1] * 30 + [0] * 30))
    s = model.scores([t.encode() for t in good[30:] + bad[30:]])
    assert (s[:10] > 0.5).all() and (s[10:] < 0.5).all()
    ids, first = q.features([b"", b"a b", b"a"], 18)
    assert np.diff(first).tolist() == [0, 6, 2] and len(ids) == 8
    labels = spark.createDataFrame([(30 + 3 * i, i % 2, 0) for i in range(20)] + [(0, None, 0), (30, 1, 0), (33, 7, 1)], "doc_id long, quality int, toxic int")
    out = q.score(docs, q.train(docs, labels, F.lit(True)))
    assert out.count() == docs.count() and out.where("score is null or score < 0 or score > 1").count() == 0
    assert q.score(none, q.train(none, labels, F.lit(True))).count() == 0


def test_quality_model_is_ftrl():
    """Weights and scores against the update rule in plain Python, one weight at a time."""
    from depmine.llm import quality_model as q

    rng = random.Random(14)
    texts = [" ".join(rng.choice(["ab", "Cd", "e9", "##"]) for _ in range(rng.randint(0, 12))).encode() for _ in range(30)]
    labels = [rng.randrange(2) for _ in texts]
    alpha, beta, l1, l2, bits = 0.3, 1.0, 0.02, 1.0, 10
    model = q.fit(texts, np.array(labels), bits=bits, passes=3)
    z, g2, bias = collections.Counter(), collections.Counter(), 1 << bits

    def weight(i):
        sign = 1 if z[i] > 0 else -1
        return 0.0 if abs(z[i]) <= l1 else -(z[i] - sign * l1) / ((beta + g2[i] ** 0.5) / alpha + l2)

    def values(t):
        ids = q.features([t], bits)[0].tolist()
        return {**{i: n / len(ids) ** 0.5 for i, n in collections.Counter(ids).items()}, bias: 1.0}

    order = np.random.default_rng(7)
    for _ in range(3):
        for k in order.permutation(len(texts)):
            x = values(texts[k])
            w = {i: weight(i) for i in x}
            p = 1 / (1 + np.exp(-sum(w[i] * v for i, v in x.items())))
            for i, v in x.items():
                g = (p - labels[k]) * v * 0.5 / (labels.count(labels[k]) / len(labels))
                z[i] += g - ((g2[i] + g * g) ** 0.5 - g2[i] ** 0.5) / alpha * w[i]
                g2[i] += g * g
    assert abs(model.bias - weight(bias)) < 1e-9 and all(abs(model.weights[i] - weight(i)) < 1e-6 for i in range(bias))
    want = [1 / (1 + np.exp(-sum(weight(i) * v for i, v in values(t).items()))) for t in texts]
    assert np.allclose(model.scores(texts), want, atol=1e-5)


def test_samples_are_bounded(spark):
    """Whatever is repeated, a sample has different rows within its bounds."""
    from depmine.llm.frames import raw_text, sampled

    rows = [(7, "same text", "en")] * 500 + [(7, f"text {i}", "en") for i in range(100)] + [(i, "x" * 400, "fr") for i in range(100)] + [(1, "y" * 5000, "fr"), (2, None, "fr"), (3, "", "en")]
    docs = raw_text(spark.createDataFrame(rows, "doc_id long, text string, lang string").repartition(5), "lang")
    for bound, most in ((30, 10_000), (1000, 4000), (1000, 1 << 20)):
        out = [(r["doc_id"], bytes(r["text"]), r["lang"]) for r in sampled(docs, bound, most, "lang").collect()]
        assert len(out) == len(set(out)) and set(out) <= {(i, (t or "").encode(), g) for i, t, g in rows if t}
        for lang, n in (("en", 101), ("fr", 101)):
            own = [t for _, t, g in out if g == lang]
            assert 0 < len(own) <= min(bound, n) and sum(map(len, own)) <= most
    assert len(sampled(docs, 1000, 1 << 20).collect()) == 202
    assert sampled(docs.limit(0), 10, 1000).count() == 0 and sampled(docs.limit(0), 10, 1000, "lang").count() == 0


CLASHES = ["k_doc", "__d", "__g", "__h", "row", "number", "hash", "key", "c_doc", "c_found", "c_words", "matches", "doc", "n_shingles", "component_id", "base_failed", "word_chars", "whole", "narrow", "sample_mark", "a.b"]


def test_clashing_columns(docs, small, spark):
    """Stages that keep rows keep them with any further columns."""
    import corpus_pipeline

    wide = docs.select("*", *(F.lit(i).alias(c) for i, c in enumerate(CLASHES)))
    for name, stage in corpus_pipeline.STAGES[:-1]:
        few, many = stage(spark, docs, small), stage(spark, wide, small)
        assert many.columns == wide.columns, name
        assert collections.Counter(tuple(r)[: len(docs.columns)] for r in many.collect()) == collections.Counter(tuple(r) for r in few.collect()), name
    bare = docs.select("doc_id", "text")
    assert dict(corpus_pipeline.STAGES)["quality_rules"](spark, bare, small).count() > 0


def test_jaccard_join(docs, none, monkeypatch):
    from depmine.llm import jaccard_join as q

    sets = []
    for doc_id, text, *_ in ROWS:
        w = words((text or "").translate(ABC))
        sets.append((doc_id, frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])))
    parent = {i: i for i, _ in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, (a, x) in enumerate(sets):
        for b, y in sets[:i]:
            common = len(x & y)
            if common and 4 * common >= 3 * (len(x) + len(y) - common):
                ra, rb = root(a), root(b)
                parent[max(ra, rb)] = min(ra, rb)
    want = collections.Counter((i, len(x), root(i)) for i, x in sets)
    # with 3, the large groups take the rounds; with a CROWD of 2, shingles of a few sets are split, and cells hold two of them
    for few, crowd, cell in ((48, 4096, 512), (3, 4096, 512), (3, 2, 2)):
        for name, value in (("FEW", few), ("CROWD", crowd), ("CELL", cell)):
            monkeypatch.setattr(q, name, value)
        assert collections.Counter(tuple(r) for r in q.linked(docs).collect()) == want
    kept = q.representatives(docs)
    assert kept.columns == docs.columns and {r["doc_id"] for r in kept.collect()} == {root(i) for i, _ in sets}
    assert q.linked(none).count() == 0


def test_groups_meet_in_cells(spark, monkeypatch):
    from depmine.llm import jaccard_join as q

    rng = random.Random(31)
    rows = []
    for group, members in enumerate((40, 25, 9, 3)):
        keys = rng.sample(range(1, 90), members)
        rows += [(group, 1 + group % 2, key, 20 + key % 7, 1 + key % 3, 22 + key % 9, 5 if key % 4 else key) for key in keys]
    rows = [r for r in rows if len({o[6] for o in rows if o[0] == r[0]}) > 1]
    small = [(3, 8, 1, 2), (4, 12, 2, 3), (10, 20, 1, 3), (1, 89, 1, 3)]
    total, least, met = collections.Counter(), {}, set()
    for x in rows:
        for y in rows:
            if x[0] == y[0] and x[2] < y[2] and x[6] != y[6] and x[3] <= y[5] and y[3] <= x[5]:
                pair = x[2], y[2]
                met.add(x[2])
                total[pair] += x[1]
                least[pair] = min(least.get(pair, 99), x[4], y[4])
    for a, b, shared, needed in small:
        if a in met:
            total[a, b] += shared
            least[a, b] = min(least.get((a, b), 99), needed)
    want = sorted(p for p in total if total[p] >= least[p])
    lists = spark.createDataFrame(rows, "id long, shared int, key long, n long, ell long, partner long, label long")
    rest = spark.createDataFrame(small, "a long, b long, shared int, needed int")
    for cell in (512, 4, 1):
        monkeypatch.setattr(q, "CELL", cell)
        assert sorted(tuple(r) for r in q._across(lists, rest).collect()) == want


def without_ids():
    """Rows with and without doc_id: lone texts, blank ones, copies, a set without doc_id between two that are linked only through it."""
    rng = random.Random(21)
    vocabulary = ["".join(rng.choice("abcdefghijklmnop") for _ in range(rng.randint(3, 7))) for _ in range(3000)]
    prose = lambda n: [rng.choice(vocabulary) for _ in range(n)]
    middle, lone, twice = prose(120), prose(90), prose(200)
    left, right = [*middle[:-12], *prose(12)], [*prose(12), *middle[12:]]
    rows = [(7, left), (3, right), (None, middle), (None, middle), (11, prose(80)), (None, lone), (None, prose(70)), (None, twice), (None, twice), (None, [*twice[:-3], "other", *twice[-2:]]), (None, ["two", "words"]), (5, prose(60)), (None, prose(60))]
    rows = [(i, " ".join(w)) for i, w in rows]
    rows += [(5, rows[-2][1]), (None, rows[-2][1]), (None, None), (None, ""), (13, None)]
    return [(i, t, "en", "s0", len(t or ""), "no", n, "s", "w", 2) for n, (i, t) in enumerate(rows)]


def one_of_each_group(rows):
    """By brute force: rows that stay for sure (as a multiset), and groups of rows without doc_id of which one stays; component ids."""
    sets = []
    for _, text, *_ in rows:
        w = words((text or "").translate(ABC))
        sets.append(frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else []))
    group = list(range(len(rows)))
    for i, x in enumerate(sets):
        for j, y in enumerate(sets[:i]):
            if 4 * len(x & y) >= 3 * len(x | y) > 0:
                group = [group[j] if g == group[i] else g for g in group]
    least = {g: min((r[0] for r, h in zip(rows, group, strict=True) if h == g and r[0] is not None), default=None) for g in group}
    sure = collections.Counter(tuple(r) for r, g, x in zip(rows, group, sets, strict=True) if not x or r[0] is not None and r[0] == least[g])
    open_ = collections.defaultdict(list)
    for r, g, x in zip(rows, group, sets, strict=True):
        if x and least[g] is None:
            open_[g].append(tuple(r))
    return sure, list(open_.values()), collections.Counter((r[0], len(x), least[g]) for r, g, x in zip(rows, group, sets, strict=True))


def test_jaccard_join_without_ids(spark, monkeypatch):
    from depmine.llm import jaccard_join as q

    rows = without_ids()
    docs = spark.createDataFrame(rows, SCHEMA).repartition(3)
    sure, groups, components = one_of_each_group(rows)
    assert (7, 116, 3) in components and (None, 116, 3) in components and sorted(map(len, groups)) == [1, 1, 1, 1, 3]
    assert collections.Counter(tuple(r) for r in q.linked(docs).collect()) == components
    kept = q.representatives(docs)
    assert kept.columns == docs.columns
    rest = collections.Counter(tuple(r) for r in kept.collect())
    assert sure <= rest
    rest -= sure
    assert rest.total() == len(groups) and all(sum(rest[r] for r in g) == 1 for g in groups)


def test_components(spark):
    from depmine.llm.components import components

    rng = random.Random(6)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(180)] + [(i, i + 1) for i in range(400, 460)]
    parent = {}

    def root(x):
        parent.setdefault(x, x)
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        ra, rb = root(a), root(b)
        parent[max(ra, rb)] = min(ra, rb)
    want = {x: root(x) for a, b in edges if a != b for x in (a, b)}
    found = {r["node"]: r["component"] for r in components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert found == want


URLS = ["https://a.example.com/en/x?y", "http://www.example.com/en/", "HTTP://EXAMPLE.com", "http://x.net/es/1#z", "http://net/fr/", "http://.com/", "http://notexample.com/en/", "a://b://c.net/es/1", "://net/es/", "x", "", None, "http://x.com/de", "http://x.com/de"]


def test_url_filter(spark):
    from depmine.llm import url_filter as q
    from depmine.llm.queries import URL_RULES

    pages = spark.createDataFrame([(i, u, "h", "z") for i, u in enumerate(URLS)], "page_id long, url string, host string, rule string")
    for r in q.judge(pages, URL_RULES).collect():
        u, host, path = URLS[r["page_id"]], "", ""
        if u and "://" in u:
            rest = u.split("://", 1)[1]
            host = re.match(r"[^/?#]*", rest)[0]
            path, host = re.match(r"[^?#]*", rest[len(host) :])[0], host.translate(ABC)
        fit = [x for x in URL_RULES if (host == x[: x.index("/")] or host.endswith("." + x[: x.index("/")])) and path.startswith(x[x.index("/") :])]
        rule = max(fit, key=len, default=None)
        assert (r["host"], r["path"], r["rule"], r["verdict"]) == (host, path, rule, URL_RULES.get(rule, "allow"))
    universe = spark.range(3000).select(F.concat(F.lit("k"), "id").alias("key"))
    listed = [f"k{i}" for i in range(0, 3000, 37)]
    c = q.cascade(spark, listed, universe, rate=0.3, least_bits=2)
    assert len(c.levels) > 1
    assert {r["key"] for r in universe.where(c.listed(F.col("key"))).collect()} == set(listed)
    assert q.judge(pages.limit(0), URL_RULES).count() == 0
    assert {r["verdict"] for r in q.judge(pages, {}).collect()} == {"allow"}


def test_url_filter_many_rules(spark):
    from depmine.llm import url_filter as q

    rules = {f"h{i}.com/" + f"d{i % 7}/" * (i % 2): ("allow", "block")[i % 3 > 0] for i in range(10_000)}
    urls = [f"http://{'www.' * (i % 4 > 1)}h{i * 7 % 14_000}.com/d{i % 7}/x" for i in range(3000)]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    host, path = q.host_path(F.col("url"))
    universe = pages.select(F.explode(q.candidates(host, path, [1, 2], [])).alias("key"))
    listed = list(rules)
    assert len(q.cascade(spark, listed, universe).levels) > 1
    for most in (200_000, 4000):  # one cascade, and several
        for r in q.judge(pages, rules, most=most).collect():
            h, d = re.match(r"http://(?:www\.)?([^/]*)/([^/]*)/", urls[r["page_id"]]).groups()
            rule = next((k for k in (f"{h}/{d}/", f"{h}/") if k in rules), None)
            assert (r["rule"], r["verdict"]) == (rule, rules.get(rule, "allow"))


def test_decontamination(spark, docs, none):
    from depmine.llm import decontaminate as q

    word = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").translate(ABC))
    passage = words(ROWS[9][1])
    items = [(1, " ".join(passage[5:25])), (2, "One"), (3, None), (4, ""), (5, "not in any document of these at all, surely no"), (10, " ".join(passage[:12]).upper()), (10, "b c"), (20, " ".join(passage[30:40]))]
    items += [*items, (20, " ".join(passage[30:40]))]  # repeated rows are one item
    bench = spark.createDataFrame(items, "item_id long, text string")
    windows = collections.defaultdict(set)
    for i, t in items:
        w = word(t)
        n = min(10, len(w))
        for s in range(len(w) - n + 1 if n else 0):
            windows[tuple(w[s : s + n])].add(str(i))
    want = collections.Counter()
    for doc_id, text, *_ in ROWS:
        w, hit, found = word(text), set(), set()
        for n in {len(x) for x in windows}:
            for s in range(len(w) - n + 1):
                if tuple(w[s : s + n]) in windows:
                    hit |= set(range(s, s + n))
                    found |= windows[tuple(w[s : s + n])]
        want[doc_id, len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), bool(hit)] += 1
    assert collections.Counter(tuple(r) for r in q.report(docs, bench).collect()) == want
    assert collections.Counter(tuple(r) for r in q.report(docs, bench, broadcast_terms=0).collect()) == want
    clean = q.clean(docs, bench)
    assert clean.columns == docs.columns and clean.count() == sum(n for k, n in want.items() if not k[-1])
    assert q.report(docs, bench.limit(0)).where("contaminated").count() == 0 and q.report(none, bench).count() == 0
    twice = docs.sparkSession.createDataFrame([(1, items[-1][1]), (None, "x " + items[-1][1]), (None, "y")], "doc_id long, text string")
    assert sorted((r["n_words"], r["n_hit"]) for r in q.report(twice, bench.where("item_id = 20")).collect()) == [(1, 0), (10, 10), (11, 10)]
    many = docs.sparkSession.createDataFrame([(1, "a " * 40 + "b")], "doc_id long, text string")
    assert q.proximity_matches(many, docs.sparkSession.createDataFrame([(1, "a b")], "item_id long, text string"), slop=30).count() == 1
    near = q.proximity_matches(docs, bench)
    assert {r["doc_id"] for r in near.where("item_id = '1'").collect()} >= {8 * 3, 9 * 3}


def test_language_model_is_kneser_ney():
    """Log-probabilities against interpolated Kneser-Ney over plain dictionaries."""
    from depmine.llm import language_id as q

    rng = random.Random(12)
    order = 4
    samples = {lang: [" ".join("".join(rng.choice(letters) for _ in range(rng.randint(1, 6))) for _ in range(30)).encode() for _ in range(20)] for lang, letters in (("aa", "abcd"), ("bb", "cdeü"))}
    model = q.fit(samples, order=order)
    counted = {lang: [w.decode() for i, t in enumerate(s) if i % 5 for w in t.split()] for lang, s in samples.items()}
    alphabet = {c for words_ in counted.values() for w in words_ for c in w} | {"$"}
    uniform = 1 / (len(alphabet) + 1)
    for j, lang in enumerate(model.langs):
        raw, before = collections.Counter(), collections.defaultdict(set)
        for w in counted[lang]:
            line = ["^", *w, "$"]
            for end in range(1, len(line)):
                for n in range(1, min(order, end + 1) + 1):
                    raw[tuple(line[end - n + 1 : end + 1])] += 1
                    if n < order and n <= end:
                        before[tuple(line[end - n + 1 : end + 1])].add(line[end - n])
        count = {g: len(before[g]) if len(g) < order and before[g] else n for g, n in raw.items()}
        total, kinds, discount = collections.Counter(), collections.Counter(), {}
        for g, n in count.items():
            total[g[:-1]] += n
            kinds[g[:-1]] += 1
        for n in range(1, order + 1):
            ones, twos = (sum(c == k for g, c in count.items() if len(g) == n) for k in (1, 2))
            discount[n] = min(0.95, max(0.1, ones / max(1.0, ones + 2.0 * twos)))

        def probability(line, end, n):
            if n == 0:
                return uniform
            g = tuple(line[end - n + 1 : end + 1])
            lower = probability(line, end, n - 1)
            if not total[g[:-1]]:
                return lower
            return max(count.get(g, 0) - discount[n], 0) / total[g[:-1]] + discount[n] * kinds[g[:-1]] / total[g[:-1]] * lower

        tried = sorted({w for v in counted.values() for w in v})[:150] + ["zzz", "axb", "üü"]
        logs, _ = model.word_logs([w.encode() for w in tried])
        for w, found in zip(tried, logs[:, j], strict=True):
            line = ["^", *w, "$"]
            want = sum(np.log(probability(line, end, min(order, end + 1))) for end in range(1, len(line)))
            assert abs(want - found) < 1e-9, (lang, w)


def test_language_id(docs, none):
    from depmine.llm import language_id as q

    rng = random.Random(9)
    make = lambda syllables, n: [" ".join("".join(rng.choice(syllables) for _ in range(3)) for _ in range(40)) for _ in range(n)]
    one, two = ["the", "ing", "and", "er"], ["sch", "ung", "der", "ü"]
    model = q.fit({"aa": [t.encode() for t in make(one, 30)], "bb": [t.encode() for t in make(two, 30)]})
    texts = [t.encode() for t in make(one, 10) + make(two, 10)] + [b"", b"12 ###", "日本".encode()]
    lang, score, ce, rejected = model.predict(texts)
    assert lang[:22] == ["aa"] * 10 + ["bb"] * 10 + ["und"] * 2 and lang[22] in ("aa", "bb")
    assert ((0 <= score) & (score <= 1)).all() and rejected[20] and rejected[22] and not rejected[:20].any()
    # each context's probabilities sum to one
    letters = sorted({c for t in make(one + two, 80) for c in t if c != " "})
    points = [[ord(c)] for c in letters]
    for j, lang_ in enumerate(model.langs):
        del lang_
        for context in ("t", "th", ""):
            total = 0.0
            for p in [*points, [10]]:
                word = (context + chr(p[0])).encode() if p != [10] else context.encode()
                if not word:
                    continue
                pts, first = q._code_points([word])
                prob = model._probabilities(pts, first)[:, j]
                total += prob[len(context)]
            assert 0.9 < total <= 1.0 + 1e-6 or context == ""
    trained = q.train(docs, F.lit(True))
    out = q.predict(docs, trained)
    assert out.count() == docs.count() and out.where("lang_pred not in ('en', 'fr', 'und')").count() == 0
    assert q.predict(none, q.train(none, F.lit(True))).count() == 0


def test_language_id_learns_from_all_rows(spark):
    """Counts, temperature and limits are those of all rows, of however many, however long, in however many languages."""
    from depmine.llm import language_id as q

    rng = random.Random(13)
    prose = lambda letters, n: " ".join("".join(rng.choice(letters) for _ in range(rng.randint(1, 7))) for _ in range(n))
    letters = {f"l{i}": "abcdefghijklmnopqrstuvwxyzäöüßéñ"[3 * i : 3 * i + 5] for i in range(9)}
    rows = [(g, prose(a, rng.randint(5, 30))) for g, a in letters.items() for _ in range(40)]
    rows += [("l0", prose("abcde", 3)) for _ in range(1200)] + [("l1", "Rare " + prose("defgh", 150_000))]  # more rows, a longer text than samples held
    rows += [("l2", rows[80][1])] * 3 + [("one", "only text"), ("none", " \n "), ("none", ""), ("l3", None), (None, "zzz")]
    rng.shuffle(rows)
    docs = spark.createDataFrame([(i, t, g) for i, (g, t) in enumerate(rows)] + [(-1, "xyzzy", "l4")], "doc_id long, text string, lang string").repartition(3)
    model = q.train(docs, F.col("doc_id") >= 0)
    by = collections.defaultdict(list)
    for g, t in rows:
        if g and words(t):
            by[g].append(t)
    assert model.langs == sorted(by) and len(model.langs) > q.LANGS
    counted = lambda found: q.fit({g: [" ".join(v).encode()] for g, v in found.items()})  # noqa: E731  # one text: none is held back
    tried = sorted({w.encode() for v in by.values() for t in v for w in words(t)})[::20] + [b"rare", b"xyzzy", "日本".encode(), b"only"]
    assert np.allclose(model.word_logs(tried)[0], counted(by).word_logs(tried)[0], rtol=0, atol=1e-9)

    half = {r["text"]: r["half"] for r in docs.where("text is not null").select("text", F.pmod(F.xxhash64(F.col("text").cast("binary")), F.lit(2)).alias("half")).distinct().collect()}
    own, gaps = collections.defaultdict(list), []
    for f in (0, 1):
        other = counted({g: [t for t in v if half[t] != f] or [""] for g, v in by.items()})
        for j, g in enumerate(other.langs):
            texts = [t.encode() for t in by[g] if half[t] == f] if g != "one" else []
            ce, _ = other.entropies(texts)
            own[g] += ce[:, j].tolist()
            gaps += [(c - c.min(), j) for c in ce]
    for g, limit in zip(model.langs, model.limit, strict=True):
        want = np.quantile(own[g], 0.999, method="inverted_cdf") + 0.5 if own[g] else np.inf
        assert limit == want or 0 <= limit - want < 0.001, (g, limit, want)
    losses = {s: np.mean([s * gap[j] + np.log(np.exp(-s * gap).sum()) for gap, j in gaps]) for s in (1, 2, 4, 8, 16, 32, 64)}
    assert model.scale == min(losses, key=losses.get)
    assert model.predict([b"only text"])[0] == ["one"] and not model.predict([b"only text"])[3][0]


def test_pipeline(spark, small):
    import corpus_pipeline
    from depmine.llm import packing
    from depmine.llm.frames import documents

    docs = documents(spark, small)
    kept = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, kept, small)
        assert out.columns == docs.columns, name
        out = out.cache()
        assert 0 < out.count() <= kept.count()
        kept = out
    last = corpus_pipeline.STAGES[-1][1](spark, kept, small)
    assert last.columns == [c.split()[0] for c in packing.SCHEMA.split(", ")]
    assert {r["doc_id"] for r in last.select("doc_id").distinct().collect()} == {r["doc_id"] for r in kept.select("doc_id").collect()}
    assert corpus_pipeline.run(spark, small).count() > 0


def test_pipeline_without_ids(spark, small):
    """The stages, rows without doc_id among them, against brute force; stages keep or mask rows for their texts only."""
    import corpus_pipeline
    from depmine.llm.frames import documents

    rows = without_ids()
    passage = max((r["text"] or "" for r in documents(spark, small, "benchmark").collect()), key=len)
    extra = " ".join(f"{a}{b}" for b in "bcdfghklmn" for a in "aeiou")
    leaked = (None, f"{extra} {passage} end", "en", "s0", 1, "no", 100, "s", "w", 2)
    secret = (None, " ".join(f"{b}{a}" for a in "aeiou" for b in "bcdfghklmnp") + ' password = "hunter2xyz" ok', "en", "s0", 1, "no", 101, "s", "w", 2)
    rows += [leaked, secret]
    stages = dict(corpus_pipeline.STAGES)
    run = lambda name, df: stages[name](spark, df, small).cache()
    held = lambda df: collections.Counter(tuple(r) for r in df.collect())
    docs = run("quality_rules", spark.createDataFrame(rows, SCHEMA).repartition(3))
    assert held(docs) == collections.Counter(tuple(r) for r in rows if len(words(r[1])) >= 50)
    docs = run("jaccard_join", docs)
    sure, groups, _ = one_of_each_group([r for r in rows if len(words(r[1])) >= 50])
    rest = held(docs)
    assert sure <= rest and (rest - sure).total() == len(groups) and all(sum((rest - sure)[r] for r in g) == 1 for g in groups)
    docs = run("decontamination", docs)
    assert held(docs) == rest - collections.Counter([leaked])
    docs = run("secret_scan", docs)
    assert len(held(docs)) == len(rest) - 1 and sum(r["doc_id"] is None for r in docs.collect()) == sum(r[0] is None for r in rest.elements()) - 1
    assert "hunter2xyz" not in " ".join(r["text"] for r in docs.collect())
    packed = run("packing", docs).groupBy("doc_id").agg(F.sum("length").alias("n"), F.countDistinct("ids_crc32").alias("d")).collect()
    assert {r["doc_id"] for r in packed} == {r["doc_id"] for r in docs.collect()}


def test_registered():
    import __spark_entry__ as entry

    names = entry.queries()
    assert "pipeline" in names and all(any(n.startswith(f"op{i}_") for n in names) for i in range(1, 11))


def alternating(n, a="a", b="b"):
    """The word that doubles by its own complement: polynomial hashes modulo a power of two cannot tell it from its complement."""
    w = a
    while len(w) < n:
        w += w.translate(str.maketrans(a + b, b + a))
    return w


def test_structured_strings(monkeypatch):
    from depmine import _tokenizer_assets

    from depmine.llm import jaccard_join, packing, quality_rules, repeats
    from depmine.llm import text as tx

    encoder = packing.Encoder(_tokenizer_assets.path("word_bpe_49k.json"))
    for n in (512, 1024, 2048, 4096):
        x, y = alternating(n), alternating(n, "b", "a")
        t = f"{x} {y}"
        assert next(encoder.ids([t.encode()], 1)).tolist() == [*encoder.tokenizer.encode(t, add_special_tokens=False).ids, 1]
        assert quality_rules.measured([f"{x}\n{y}\n{x}\n".encode()])[0][:5].tolist() == [3, 3 * n, 0, 3, 1]
        h, first = jaccard_join.shingle_sets([x.encode(), y.encode(), x.encode()], 5)
        keys = jaccard_join.set_keys(h, first)
        assert keys[0] == keys[2] != keys[1]
        hashes = tx.Words([t.encode()]).hash
        assert hashes[0] != hashes[1]
    assert len(repeats.triggers(np.frombuffer(alternating(4096).encode(), np.uint8), repeats.Parse(100, 8, 14, 32))) > 0
    # what rests on equal words and lines compares them: hashes of few values change nothing
    texts = [(r[1] or "").encode() for r in ROWS[:80]]
    want, measures = [a.tolist() for a in encoder.ids(texts, 1)], quality_rules.measured(texts)
    real = tx.Prefix.of
    monkeypatch.setattr(tx.Prefix, "of", lambda self, a, b: real(self, a, b) % np.uint64(61))
    fresh = packing.Encoder(_tokenizer_assets.path("word_bpe_49k.json"))
    assert [a.tolist() for a in fresh.ids(texts, 1)] == want
    assert (quality_rules.measured(texts)[:, :5] == measures[:, :5]).all()


def test_prefix_hashes():
    from depmine.llm import text as tx

    rng = np.random.default_rng(2)
    a, b = (rng.integers(0, tx.PRIME, 500, dtype=np.uint64) for _ in range(2))
    a[:9] = b[:9] = tx.PRIME - 1
    assert [int(x) * int(y) % tx.PRIME for x, y in zip(a, b, strict=True)] == tx.times(a, b).tolist()
    v = rng.integers(0, 256, 40_000).astype(np.uint8)
    v[20_000:] = v[:20_000]
    wide = a[v % 250]
    for values in (v, wide):
        p = tx.Prefix(values)
        start, size = rng.integers(0, 10_000, 300), rng.integers(0, 9_000, 300)
        assert (p.of(start, start + size) == p.of(start + 20_000, start + 20_000 + size)).all()
        assert len(set(p.of(start, start + 9_000).tolist())) == len(set(start.tolist()))
        for width in (1, 3, 8, 35):
            g = tx.grams(values, width)
            assert len(g) == len(v) - width + 1 and (g[: 20_000 - width] == g[20_000 : 40_000 - width]).all()
