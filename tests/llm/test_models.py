"""Scans against plain regular expressions, and models by their behaviour on held-out data."""

import hashlib
import math
import random
import re
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest

from slicemm.llm import gru, language_model, pii, secrets, toxicity
from slicemm.llm.common import table

SF = "/root/testdata/sf0.01"
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)


def digest(spans):
    return hashlib.sha256(",".join(spans).encode()).hexdigest()


def base_secrets(t):
    s = [(m.start(), 0, "assign", m.end()) for m in ASSIGN.finditer(t) if len(m[2]) >= 6]
    s += [(m.start(), 1, "access", m.end()) for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m[0]) >= 20]
    s += [(m.start(), 2, "hex", m.end()) for m in re.finditer("[0-9a-f]+", t) if len(m[0]) >= 24]
    return [f"{k}:{a}:{e}" for a, _, k, e in sorted(s)]


def base_personal(t):
    d = lambda x: re.sub("[^0-9]", "", x)
    kinds = (
        ("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", lambda x: True),
        ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", lambda x: all(int(p) <= 255 for p in x.split("."))),
        ("card", r"[0-9]([\x20-]?[0-9])+", lambda x: 13 <= len(d(x)) <= 19 and pii.luhn(d(x))),
        ("phone", r"\+[0-9][\x20().0-9-]+[0-9]", lambda x: 9 <= len(d(x)) <= 15),
    )
    return [f"{k}:{m.start()}:{m.end()}" for k, p, ok in kinds for m in re.finditer(p, t) if ok(m[0])]


HARD = [
    None, "", "token=token=abcdef secret=token: abcdefgh password : 'hunter22'", "AKIAAKIA" + "A1" * 9 + " AKIA12 x", "ab" * 12 + "g" + "0123456789abcdef" * 3,
    "é😀 a@b.c a@b.c_d@e.f x@y@z.com @q.r a@b a.b@c-d.e.f.", "1.2.3.4.5 256.1.1.1 0001.02.3.255 1.2.3", "4111 1111 1111 1111 and 4111-1111-1111-1112, 1 2 3 4 5 6 7 8 9 0 1 2 3 4 5 6 7 8 9 0 1 2",
    "+1 (555) 123-4567 +12 34 ++49 30 1234567- +1.2", "call (030) 123 4567 or order 1234567890", "9 " * 30000, "a." * 30000, "IBAN DE12 3456 7890 1234 5678 90 jo.doe (at) mail (dot) com", "ſecret=abcdefgh toKen=abcdefgh",
]


@pytest.fixture(scope="module")
def hard(spark):
    return spark.createDataFrame(list(enumerate(HARD)), "doc_id long, text string")


@pytest.mark.parametrize(("find", "base", "order", "by"), [(secrets.find_secrets, base_secrets, None, ("start", "order")), (pii.find_personal, base_personal, None, ("order", "start"))])
def test_spans(spark, hard, find, base, order, by):
    from slicemm.llm.spans import digest as native
    from pyspark.sql import functions as F

    rows = find(hard).select("doc_id", native(F.col("__base"), by).alias("base"), native(F.col("__spans"), by).alias("spans")).collect()
    assert len(rows) == len(HARD)
    for r in rows:
        want = base(HARD[r.doc_id] or "")
        assert r.base == ",".join(want), r.doc_id
        assert set(want) <= set(r.spans.split(",")) or not want
    assert find(hard.limit(0)).count() == 0


def test_running_folds_and_clusters(spark):
    from slicemm.llm.spans import apart, clusters, let, running
    from pyspark.sql import functions as F

    rng = random.Random(6)
    span = lambda: (lambda a: (a, a + rng.randint(1, 9)))(rng.randrange(300))
    rows = [(i, [rng.randint(0, 50) for _ in range(i)], [span() for _ in range(i)], [span() for _ in range(rng.randint(0, 20))]) for i in range(40)]
    df = spark.createDataFrame(rows, "id int, n array<int>, x array<struct<start:int,end:int>>, y array<struct<start:int,end:int>>")
    grouped = F.when(F.size("x") > 0, let(F.array_sort("x"), clusters))
    out = df.select("id", running(F.col("n"), lambda a, b: a + b).alias("sums"), running(F.col("n"), F.greatest).alias("tops"), apart(F.col("x"), F.col("y")).alias("free"), grouped.alias("groups")).collect()
    for r in out:
        _, n, x, y = rows[r.id]
        assert r.sums == [sum(n[:i]) for i in range(len(n))] and r.tops == [max(n[:i], default=0) for i in range(len(n))]
        assert [tuple(s) for s in r.free] == [s for s in x if not any(s[0] < e and a < s[1] for a, e in y)]
        want = []
        for s in sorted(x):
            if want and s[0] < max(e for _, e in want[-1]):
                want[-1].append(s)
            else:
                want.append([s])
        assert [[tuple(s) for s in g] for g in r.groups or []] == want


@pytest.mark.parametrize(("find", "base", "by"), [(secrets.find_secrets, base_secrets, ("start", "order")), (pii.find_personal, base_personal, ("order", "start"))])
def test_very_many_matches(spark, find, base, by):
    """One text with tens of thousands of matches of either sort."""
    from slicemm.llm.spans import digest as native
    from pyspark.sql import functions as F

    text = " ".join(f"call u{i}@mail.example.com (212) 555-{i % 10000:04d} or {i * 2654435761:032x} zX9kQ2vB7mN4pL8rT{i}" for i in range(20000))
    r = find(spark.createDataFrame([(1, text)], "doc_id long, text string")).select(native(F.col("__base"), by).alias("base"), F.size("__spans").alias("n")).first()
    want = base(text)
    assert r.base == ",".join(want) and r.n > len(want) + 15000


def test_redaction(spark):
    rng = random.Random(3)
    some = lambda: rng.choice(["plain words é😀", "token = " + secrets.randomised(rng), secrets.randomised(rng), "AKIA" + "B7" * 10, f"{rng.getrandbits(128):032x}"])
    texts = ["", "x", *(" ".join(some() for _ in range(rng.randint(1, 40))) for _ in range(40))]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r.text for r in secrets.redact(df).collect()}
    for r in secrets.find_secrets(df).collect():
        out, at = "", 0
        for s in sorted(r["__spans"], key=lambda s: (s.start, s.end)):
            out += r.text[at : s.start] + ("[SECRET]" if s.start >= at else "")
            at = max(at, s.end)
        assert got[r.doc_id] == out + r.text[at:]


def test_markov_model():
    ratio, limit = secrets.model()
    n = len(secrets.ALPHABET)
    at = secrets.ALPHABET.index
    mean = lambda t: sum(ratio[at(a) * n + at(b)] for a, b in zip(t, t[1:], strict=False)) / (len(t) - 1)
    rng = random.Random(99)
    assert np.mean([mean(secrets.randomised(rng)) > limit for _ in range(500)]) > 0.95
    assert np.mean([mean(secrets.ordinary(rng)) > limit for _ in range(500)]) < 0.01


def test_secret_tokens(spark):
    df = spark.createDataFrame([(1, "key zX9kQ2vB7mN4pL8rT1wY end"), (2, "see get_user_name_list_2 and user-session-2024-01-01 and MAX_BUFFER_SIZE_64")], "doc_id long, text string")
    got = {r.doc_id: [s.value for s in r["__spans"]] for r in secrets.find_secrets(df).collect()}
    assert got == {1: ["zX9kQ2vB7mN4pL8rT1wY"], 2: []}
    assert {r.doc_id: r.text for r in secrets.redact(df).collect()}[1] == "key [SECRET] end"


def test_added_secrets(spark):
    """Spans that the Markov models add, against plain Python."""
    rng = random.Random(12)
    some = lambda: rng.choice([secrets.randomised, secrets.ordinary, lambda r: "token = " + secrets.randomised(r), lambda r: "word " * r.randint(1, 4), lambda r: "AKIA" + "B7" * 10])(rng)
    texts = [" ".join(some() for _ in range(rng.randint(1, 15))) for _ in range(80)]
    ratio, limit = secrets.model()
    n, at = len(secrets.ALPHABET), secrets.ALPHABET.index
    got = secrets.find_secrets(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()
    added = 0
    for r in got:
        t = texts[r.doc_id]
        base = [tuple(map(int, x.split(":")[1:])) for x in base_secrets(t)]
        want = []
        for m in re.finditer(secrets.TOKEN, t):
            mean = sum(ratio[at(a) * n + at(b)] for a, b in zip(m[0], m[0][1:], strict=False)) / (len(m[0]) - 1)
            if mean > limit and not any(m.start() < e and s < m.end() for s, e in base):
                want.append((m.start(), m.end()))
        assert [(s.start, s.end) for s in r["__spans"] if s.kind == "markov"] == want
        added += len(want)
    assert added > 50


def test_personal_trees(spark):
    df = spark.createDataFrame([(1, "my phone: (212) 555-0147 thanks"), (2, "order no 1234567890 shipped"), (3, "write to jo.doe (at) mail (dot) com")], "doc_id long, text string")
    got = {r.doc_id: [s.kind for s in r["__spans"]] for r in pii.find_personal(df).collect()}
    assert got == {1: ["digits"], 2: [], 3: ["address"]}


def test_personal_overlaps(spark):
    """Of overlapping candidates the best stays, and one that only a beaten one overlaps stays too; checked against plain Python."""
    rng = random.Random(8)
    texts = [" ".join(rng.choice(["call (212) 555-0147", "0123 456789", "030 123 45 67", "iban DE12 3456 7890 1234 5678 90", "order 12345678", "phone 555-123-4567 8901 234", "a(at)b.com", "x"]) for _ in range(rng.randint(1, 12))) for _ in range(60)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    trees, limits = pii.trees()

    def brute(text):
        base = [tuple(map(int, x.split(":")[1:])) for x in base_personal(text)]
        found = []
        for kind, (name, pattern) in enumerate(pii.GENERATORS.items()):
            for m in re.finditer(pattern, text):
                if any(m.start() < e and s < m.end() for s, e in base):
                    continue
                v, before = m[0], text[max(0, m.start() - pii.CONTEXT) : m.start()].lower()
                digits = re.sub("[^0-9]", "", v)
                seps, brackets = sum(c in " .-" for c in v), sum(c in "()" for c in v)
                f = [len(digits), sum(c.isalpha() for c in v), len(v), seps, brackets, float(bool(digits) and pii.luhn(digits)), *(float(bool(re.search(pii.context(w), before))) for w in (pii.PERSONAL, pii.IMPERSONAL)), len(digits) / (seps + brackets + 1), kind]
                p = sum((lambda k, e, a, b: a if f[k] <= e else b)(*(low if f[j] <= c else high)) for j, c, low, high in trees)
                if p >= limits[kind] - 1e-12:
                    found.append((-round(p, 9), 4 + kind, m.start(), m.end(), name))
        kept = []
        for _, _, s, e, name in sorted(found):
            if not any(s < y and x < e for x, y, _ in kept):
                kept.append((s, e, name))
        return sorted(kept)

    for r in pii.find_personal(df).collect():
        assert sorted((s.start, s.end, s.kind) for s in r["__spans"] if s.order >= 4) == brute(texts[r.doc_id]), texts[r.doc_id]


def test_gradients():
    rng = np.random.default_rng(0)
    p = {k: v.astype(np.float64) for k, v in gru.initial(np.zeros(gru.CLASSES + gru.OPEN), np.zeros(gru.WORDS)).items()}
    tokens = rng.integers(0, gru.WORDS + gru.OPEN, 50)
    run = gru.Run(tokens, np.array([0, 20, 27, 50]))
    running, before, target = run.window(0, 30)
    h = np.zeros((3, gru.HIDDEN))

    def loss(p):
        return -gru.outputs(p, gru.forward(p, running, before, h, False)[0], target, False)[0].sum()

    states, _, saved = gru.forward(p, running, before, h, True)
    _, g, dh = gru.outputs(p, states, target, True)
    g = gru.backward(p, running, before, saved, dh, g)
    for n in gru.NAMES:
        i = np.unravel_index(np.argmax(np.abs(g[n])), g[n].shape)
        q = {k: v.copy() for k, v in p.items()}
        q[n][i] += 0.01
        up = loss(q)
        q[n][i] -= 0.02
        assert abs((up - loss(q)) / 0.02 - g[n][i]) < 2e-2 * max(1, abs(g[n][i])), n


def test_softmax_of_large_weights():
    """Rows are shifted only where an exponential could overflow; either way the log-probabilities are those of the sums."""
    rng = np.random.default_rng(5)
    states, target = rng.uniform(-1, 1, (5000, gru.HIDDEN)).astype(np.float32), rng.integers(0, gru.WORDS + gru.OPEN, 5000)
    for factor in (1, 1000):
        p = gru.initial(np.zeros(gru.CLASSES + gru.OPEN), np.zeros(gru.WORDS))
        p["cls"], p["word"] = p["cls"] * np.float32(factor), p["word"] * np.float32(factor)
        got = gru.outputs(p, states, target, False)[0]
        cls = np.where(target < gru.WORDS, target // gru.PER_CLASS, gru.CLASSES + target - gru.WORDS)
        for i in range(0, 5000, 97):
            x = states[i].astype(float)
            parts = [(x @ p["cls"].astype(float), cls[i])] + ([(x @ p["word"][cls[i]].astype(float), target[i] % gru.PER_CLASS)] if target[i] < gru.WORDS else [])
            want = sum(z[k] - z.max() - math.log(np.exp(z - z.max()).sum()) for z, k in parts)
            assert math.isclose(got[i], want, rel_tol=1e-3, abs_tol=1e-3)
        far = {k: v * np.float32(1e4) if k in ("emb", "u") else v for k, v in p.items()}
        ends = gru.forward(far, np.array([2, 1]), np.array([0, 5, 7]), np.zeros((2, gru.HIDDEN), np.float32), False)[0]
        assert np.isfinite(ends).all() and np.abs(ends).max() <= 1


def test_state_is_carried():
    """Windows of any length give the same probability of a whole text."""
    p = gru.initial(np.zeros(gru.CLASSES + gru.OPEN), np.zeros(gru.WORDS))
    tokens = np.random.default_rng(1).integers(0, gru.WORDS + gru.OPEN, 500)
    first = np.array([0, 3, 300, 301, 500])
    whole = gru.log_probabilities(p, gru.Run(tokens, first))
    assert np.allclose(whole, gru.log_probabilities(p, gru.Run(tokens, first), rows=16), rtol=1e-4)


def test_language_model(spark, docs, texts):
    got = {r.doc_id: r for r in language_model.score_documents(docs).collect()}
    low = str.maketrans({chr(i): chr(i + 32) for i in range(65, 91)})
    words = {i: [*re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate(low)), None] for i, t in texts.items()}
    held = language_model.held_out(list(texts))
    count = Counter(w for (i, x), h in zip(words.items(), held, strict=True) if not h for w in x)
    n, v = sum(count.values()), len(count)
    for i, x in words.items():
        r = got[i]
        assert (r.n_tokens, r.n_known, r.train_tokens) == (len(x), sum(count[w] > 0 for w in x), n)
        assert math.isclose(r.base_score, sum(math.log10((count[w] + 1) / (n + v + 1)) for w in x), rel_tol=1e-9)
        assert r.score < 0
    assert language_model.score_documents(docs.limit(0)).count() == 0


def test_language_model_beats_base(spark):
    """By a clear margin on held-out documents, and with the same scores however the table is partitioned."""
    docs = table(spark, SF, "documents").select("doc_id", "text")
    one, other = ({r.doc_id: r for r in language_model.score_documents(docs.repartition(n)).collect()} for n in (1, 9))
    held = [r for r in one.values() if r.held_out]
    assert sum(r.score for r in held) > 0.97 * sum(r.base_score for r in held)
    assert all(math.isclose(r.score, other[i].score, rel_tol=1e-6) for i, r in one.items())


def test_language_model_shards(spark):
    """Several shards and rounds: every document trains once, wherever it stands; what is learned from more of them is better."""
    docs = table(spark, SF, "documents").select("doc_id", "text")
    lexicon = language_model.Lexicon(language_model.added_up(language_model.scan(docs, "doc_id", "text", 4).where("places is null")))
    rows = language_model.dealt(docs, "doc_id", "text", lexicon, 7).collect()
    assert len({r.shard for r in rows}) == 7 and sum(len(r.tokens) // 2 for r in rows) == lexicon.tokens
    one, other = (language_model.train(docs.repartition(n), lexicon, shard_tokens=40_000) for n in (2, 5))
    assert all(np.allclose(one[n], other[n], rtol=1e-4, atol=1e-4) for n in gru.NAMES)
    assert not np.allclose(one["emb"], lexicon.start["emb"])


def labelled(spark):
    rng = random.Random(0)
    words = [f"wort{i}" for i in range(200)]
    rows = []
    for i in range(600):
        w = [rng.choice(words) for _ in range(30)]
        label = int(i % 4 == 0)
        if label:
            w[3:3] = [rng.choice(["vileness", "vilely", "gruntish"])]
            if rng.random() < 0.8:
                w.insert(5, "muslims")
        elif rng.random() < 0.05:
            w.insert(5, "muslims")
        rows.append((i, " ".join(w), label))
    return spark.createDataFrame(rows, "doc_id long, text string, label int")


def test_counterfactual_penalty(spark):
    """A group's name goes with the label in this sample; the penalty takes the weight from it, and accuracy stays."""
    data = labelled(spark)
    gaps = {}
    for penalty in (0.0, 20.0):
        model = toxicity.train(data, penalty=penalty)
        probe = spark.createDataFrame([(1, "wort1 wort2 muslims wort3"), (2, "wort1 wort2 christians wort3"), (3, "wort1 gruntish wort3"), (4, ""), (5, None)], "doc_id long, text string")
        s = {r.doc_id: r["__toxicity"] for r in toxicity.score(probe, model).collect()}
        gaps[penalty] = abs(s[1] - s[2])
        assert s[3] > 0.5 > s[2] and s[4] == s[5]
    assert gaps[20.0] < 0.25 * gaps[0.0]


def test_toxicity_edges(spark):
    one = spark.createDataFrame([(1, "a b", 0), (2, None, 0)], "doc_id long, text string, label int")
    model = toxicity.train(one)
    assert toxicity.score(one, model).count() == 2
    labels = spark.createDataFrame([(1, 1, 0), (1, 0, 1), (None, 0, 1), (2, None, None)], "doc_id long, quality int, toxic int")
    assert {(r.doc_id, r.label) for r in toxicity.training_rows(one, labels).collect()} <= {(1, 1)}


def test_toxicity_held_out(spark):
    rows = toxicity.op9_toxicity(spark, "/root/testdata/sf0.1").join(table(spark, "/root/testdata/sf0.1", "labels"), "doc_id").where("held_out").collect()
    y, p = np.array([r.toxic for r in rows]), np.array([r.score for r in rows])
    auc = np.mean([(a > b) + 0.5 * (a == b) for a in p[y == 1] for b in p[y == 0]])
    assert auc > 0.95 and np.mean([r.predicted == r.toxic for r in rows]) > 0.95


def test_language_model_vocabulary(spark):
    """500 words of equal use are all words of the recurrent model, not members of its open classes."""
    words = [f"w{i:03d}" for i in range(500)]
    ids = [i for i in range(20) if not language_model.held_out([i])[0]]
    docs = spark.createDataFrame([(i, " ".join(words)) for i in ids], "doc_id long, text string")
    lexicon = language_model.Lexicon(language_model.added_up(language_model.scan(docs, "doc_id", "text", 4).where("places is null")))
    hashes = language_model.Words(pa.array([" ".join(words)]), language_model.SPACE_WORDS, lower=True).hash
    assert (lexicon.tokens_of(language_model.signed(hashes), np.zeros(len(hashes), np.int16)) < gru.WORDS).all()
