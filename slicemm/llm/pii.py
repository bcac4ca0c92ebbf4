"""Personal data: fixed formats, and boosted trees over high-recall candidates.  DataFrame functions only.

Generators propose overlapping spans that the fixed formats miss (numbers in groups, account numbers, written-out
addresses).  Trees of depth two, boosted on logistic loss, score each from its format (digits, letters, separators, length,
Luhn, brackets) and its context (the words just before it).  They are trained on the driver from labelled samples, made by
rule from a fixed seed, and become one SQL expression; thresholds are set on held-out samples for a given precision.  Of
overlapping candidates the one with the highest score stays; one that overlaps a fixed format goes.

Patterns use possessive repeats and lookbehind, so matching is linear and does not recurse on very long texts.

Defined results: null text counts as empty; texts without a match have no spans; repeated rows give equal rows.
"""

from __future__ import annotations

import random
import re
from functools import lru_cache

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents, shielded
from .spans import NONE, apart, clusters, digest, let, number, overlapping, spans

EMAIL = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
CARD = r"(?<![0-9])[0-9](?:[\x20-]?[0-9]){12,}+"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
GENERATORS = {
    "digits": r"(?<![0-9A-Za-z+.])\(?[0-9](?:[\x20().-]{0,2}[0-9]){7,15}+(?![0-9A-Za-z])",
    "account": r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){3,7}(?![A-Za-z0-9])",
    "address": r"(?<![A-Za-z0-9._-])[A-Za-z0-9._-]{2,40}+\x20?(?:\(at\)|\[at\])\x20?[A-Za-z0-9-]{2,40}+(?:\.|\x20?(?:\(dot\)|\[dot\])\x20?)[A-Za-z]{2,10}",
}
# fixed values: words that speak for, or against, personal data before a number
PERSONAL = "phone|tel|call|mobile|cell|fax|contact|ssn|social|passport|licen[cs]e|iban|account|card|born|whatsapp"
IMPERSONAL = "order|invoice|isbn|issn|page|total|version|build|part|item|year|serial|model|pp|no|nr"
# fixed values: beginnings of the sentences of labelled samples
PERSONAL_LEADS = ("my phone", "call me on", "her mobile", "contact", "the fax number", "iban", "his passport", "account no", "ssn", "whatsapp me at")
IMPERSONAL_LEADS = ("order", "invoice no", "isbn", "see page", "the total of", "version", "build", "part", "serial number", "in the year")
PLAIN_LEADS = ("and then", "we saw", "the house at", "it was", "please note", "with about", "they said", "for the")
FEATURES = ("digits", "letters", "length", "separators", "brackets", "luhn", "personal", "impersonal", "grouped", "kind")
CONTEXT = 24
SHORTEST = 8  # characters of the shortest match of any generator


def context(words: str) -> str:
    """One of these words at the end, or a few characters without a digit before it; the same for Python and Java."""
    return rf"(?:^|[^a-z])(?:{words})[^a-z0-9]*$|(?:^|[^a-z])(?:{words})[^0-9]{{0,12}}$"


# ---------------------------------------------------------------- labelled samples, features in plain Python
def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        x = int(d) * (2 if i % 2 else 1)
        total += x - 9 if x > 9 else x
    return total % 10 == 0


def sample(rng: random.Random) -> tuple[list[float], int]:
    d = lambda n: "".join(rng.choice("0123456789") for _ in range(n))
    kind = rng.choices(range(3), (6, 2, 1))[0]
    label = rng.random() < 0.5
    if kind == 1:
        value, label = (f"{rng.choice(['DE', 'FR', 'ES', 'GB'])}{d(2)} {d(4)} {d(4)} {d(4)} {d(4)}", True) if label else ("AB12" + "".join(rng.choice("ABCDEFGH0123456789") for _ in range(12)), False)
    elif kind == 2:
        value, label = rng.choice(["jo.doe", "anna", "k_meier"]) + rng.choice([" (at) ", "(at)", "[at]"]) + "mail" + rng.choice([" (dot) ", "."]) + "com", True
    elif label:
        value = rng.choice([f"({d(3)}) {d(3)}-{d(4)}", f"0{d(3)} {d(6)}", f"{d(3)}-{d(3)}-{d(4)}", f"{d(3)}-{d(2)}-{d(4)}", f"0{d(2)} {d(3)} {d(2)} {d(2)}"])
    else:
        value = rng.choice([d(8), d(10), d(12), f"{d(4)}-{d(2)}-{d(2)}", f"{d(4)} {d(4)} {d(4)} {d(4)}", f"{d(3)}.{d(3)}.{d(3)}", f"{d(4)} {d(4)}", f"978-{d(1)}-{d(4)}-{d(4)}-{d(1)}"])
    said = rng.random()
    lead = PERSONAL_LEADS if said < (0.6 if label else 0.08) else IMPERSONAL_LEADS if said < (0.63 if label else 0.55) else PLAIN_LEADS
    before = f"{rng.choice(PLAIN_LEADS)} {rng.choice(lead)}{rng.choice([' ', ': ', ' is ', '. '])}".lower()[-CONTEXT:]
    digits = "".join(c for c in value if c.isdigit())
    letters, seps, brackets = sum(c.isalpha() for c in value), sum(c in " .-" for c in value), sum(c in "()" for c in value)
    flags = [float(bool(re.search(context(words), before))) for words in (PERSONAL, IMPERSONAL)]
    return [len(digits), letters, len(value), seps, brackets, float(luhn(digits)), *flags, len(digits) / (seps + brackets + 1), kind], int(label)


@lru_cache
def trees(samples: int = 6000, rounds: int = 40, rate: float = 0.3, precision: float = 0.98, seed: int = 5) -> tuple[tuple, tuple[float, ...]]:
    """Boosted trees of depth two, as nested (feature, cut, below, above), and for each generator the calibrated threshold on their sum."""
    rng = random.Random(seed)
    rows = [sample(rng) for _ in range(samples)]
    x, y = np.array([r[0] for r in rows]), np.array([r[1] for r in rows], float)
    fit, held = np.arange(samples) % 4 != 0, np.arange(samples) % 4 == 0
    score, out = np.zeros(samples), []
    cuts = [np.unique(np.quantile(x[:, j], np.linspace(0.05, 0.95, 12))) for j in range(x.shape[1])]

    def best(rows: np.ndarray, g: np.ndarray, h: np.ndarray) -> tuple[int, float]:
        found, gain = (0, float("inf")), 0.0
        for j, cs in enumerate(cuts):
            for c in cs:
                low = rows & (x[:, j] <= c)
                high = rows & ~(x[:, j] <= c)
                now = g[low].sum() ** 2 / (h[low].sum() + 1) + g[high].sum() ** 2 / (h[high].sum() + 1)
                if now > gain + 1e-9:
                    found, gain = (j, float(c)), now
        return found

    leaf = lambda rows, g, h: round(float(rate * g[rows].sum() / (h[rows].sum() + 1)), 5)
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-score))
        g, h = (y - p) * fit, p * (1 - p) * fit
        j, c = best(fit, g, h)
        sides = []
        for side in (x[:, j] <= c, x[:, j] > c):
            k, e = best(fit & side, g, h)
            low, high = side & (x[:, k] <= e), side & (x[:, k] > e)
            a, b = leaf(low & fit, g, h), leaf(high & fit, g, h)
            score[low] += a
            score[high] += b
            sides.append((k, round(e, 5), a, b))
        out.append((j, round(c, 5), *sides))
    limits = []
    for kind in range(len(GENERATORS)):  # the lowest score from which on enough of a generator's held-out samples are right
        mine = held & (x[:, -1] == kind)
        order = np.argsort(-score[mine])
        right = np.cumsum(y[mine][order]) / np.arange(1, mine.sum() + 1)
        good = np.flatnonzero(right >= precision)
        limits.append(float(score[mine][order][good[-1]]) if len(good) else float("inf"))
    return tuple(out), tuple(limits)


# ---------------------------------------------------------------- the same in columns
def luhn_ok(digits: Column) -> Column:
    n = F.char_length(digits)

    def term(i: Column) -> Column:
        x = F.substring(digits, n - i + 1, F.lit(1)).cast("int") * F.when(i % 2 == 0, 2).otherwise(1)
        return F.when(x > 9, x - 9).otherwise(x)

    total = F.aggregate(F.transform(F.sequence(F.lit(1), n), term), F.lit(0), lambda a, x: a + x)
    return F.when(n > 0, total % 10 == 0).otherwise(False)


def digits_of(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def base_spans(text: str) -> Column:
    n = lambda s: F.char_length(digits_of(s["value"]))
    ips = F.filter(spans(text, IP, "ip", 1), lambda s: F.forall(F.split(s["value"], r"\."), lambda p: p.cast("double") <= 255))
    cards = F.filter(spans(text, CARD, "card", 2), lambda s: F.when(n(s) <= 19, luhn_ok(digits_of(s["value"]))).otherwise(False))
    phones = F.filter(spans(text, PHONE, "phone", 3), lambda s: n(s).between(9, 15))
    return F.concat(spans(text, EMAIL, "email", 0, "@"), ips, cards, phones)


def features(s: Column, kind: int) -> list[Column]:
    value = s["value"]
    digits = digits_of(value)
    count = lambda p: (F.char_length(value) - F.char_length(F.regexp_replace(value, p, ""))).cast("double")
    before = F.lower(s["before"])
    n, seps, brackets = F.char_length(digits).cast("double"), count("[ .-]"), count("[()]")
    flag = lambda c: F.when(c, 1.0).otherwise(0.0)
    hit = lambda words: flag(before.rlike(context(words)))
    return [n, count("[A-Za-z]"), F.char_length(value).cast("double"), seps, brackets, flag(luhn_ok(digits)), hit(PERSONAL), hit(IMPERSONAL), n / (seps + brackets + 1), F.lit(float(kind))]


def score(f: Column) -> Column:
    """Sum of the trees over an array of features."""
    total = F.lit(0.0)
    for j, c, *sides in trees()[0]:
        low, high = (F.when(F.get(f, F.lit(k)) <= e, a).otherwise(b) for k, e, a, b in sides)
        total = total + F.when(F.get(f, F.lit(j)) <= c, low).otherwise(high)
    return total


def best_apart(scored: Column) -> Column:
    """Spans of candidates (p: minus the score, o, start, end, s) from the best score down: one stays if it overlaps none that stays.

    Candidates of different clusters never overlap, so each cluster is settled by itself.
    """
    take = lambda kept, c: F.when(F.exists(kept, lambda o: overlapping(c["s"], o)), kept).otherwise(F.concat(kept, F.array(c["s"])))
    ranked = lambda cluster: F.array_sort(F.transform(cluster, lambda c: F.struct(c["p"].alias("p"), c["o"].alias("o"), c["start"].alias("start"), c["s"].alias("s"))))
    settled = lambda ordered: F.flatten(F.transform(clusters(ordered), lambda c: F.aggregate(ranked(c), F.array().cast(NONE), take)))
    return F.when(F.size(scored) == 0, F.array().cast(NONE)).otherwise(let(F.array_sort(scored), settled))


@shielded
def find_personal(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs with __base (fixed formats) and __spans (these and what the trees add): kind, order, start, end, value."""
    limits = trees()[1]
    df = docs.withColumn("__body", F.coalesce(F.col(text), F.lit("")))
    df = df.withColumns({"__base": base_spans("__body"), **{f"__{g}": spans("__body", p, g, 4 + i, lead=CONTEXT, shortest=SHORTEST) for i, (g, p) in enumerate(GENERATORS.items())}})
    scored = []
    plain = lambda s: F.struct(*[s[f].alias(f) for f in ("kind", "order", "start", "end", "value")])
    for i, g in enumerate(GENERATORS):
        df = df.withColumn(f"__{g}", apart(F.col(f"__{g}"), F.col("__base")))
        with_features = F.transform(f"__{g}", lambda s: F.struct(plain(s).alias("s"), F.array(*features(s, i)).alias("f")))  # noqa: B023
        df = df.withColumn(f"__f_{g}", with_features)
        scored.append(F.transform(f"__f_{g}", lambda c: F.struct(c["s"]["start"].alias("start"), c["s"]["end"].alias("end"), c["s"]["order"].alias("o"), (-score(c["f"])).alias("p"), c["s"].alias("s"))))
        scored[-1] = F.filter(scored[-1], lambda c: -c["p"] >= limits[i])  # noqa: B023
    df = df.withColumn("__scored", F.concat(*scored))
    out = df.withColumn("__spans", F.concat("__base", best_apart(F.col("__scored"))))
    return out.drop("__body", "__scored", *[f"__{g}" for g in GENERATORS], *[f"__f_{g}" for g in GENERATORS])


def op10_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    by = ("order", "start")
    found = find_personal(documents(spark, sf_dir, "doc_id", "text"))
    return found.select("doc_id", *[number(F.col("__base"), k).alias(f"n_{k}") for k in ("email", "ip", "card", "phone")], F.sha2(digest(F.col("__base"), by).cast("binary"), 256).alias("base_sha256"), digest(F.col("__spans"), by).alias("spans"))
