"""Secret scan: fixed formats, and character Markov models of random strings against ordinary identifiers.

Two first-order models over one alphabet are trained from labelled samples, made by rule from a fixed seed: random strings
(hexadecimal, base 36, 62 and 64) and ordinary identifiers (words joined in the usual styles, with versions and dates).
Their log-likelihood ratio of each pair of characters is one constant array; a candidate (a run of token characters with
letters and digits) is a secret if its mean ratio is above a threshold, that above which no more than `false_share` of the
ordinary samples lie.  On the executors there are DataFrame functions only; all work is inside the row.

Defined results: null text counts as empty; texts without a match have no spans; repeated rows give equal rows.
"""

from __future__ import annotations

import math
import random
from functools import lru_cache

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents, shielded
from .spans import apart, blocks_of, clusters, digest, let, number, spans

ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}+"
HEX = r"[0-9a-f]{24,}+"
TOKEN = r"(?<![A-Za-z0-9+/_=-])(?=[A-Za-z+/_=-]*[0-9])(?=[0-9+/_=-]*[A-Za-z])[A-Za-z0-9+/_=-]{16,}+"
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"
# fixed values: words of ordinary identifiers
WORDS = "get set user name list item count index value data file path node tree map key table row column page view model test main config option result error message time date start end length size total order price customer address city state number type class method function return string buffer stream reader writer client server request response session event handler thread process queue stack update delete insert select create remove search filter sort merge split build version release image width height color border margin header footer button label input output source target parent child level depth weight score rank group".split()


def ordinary(rng: random.Random) -> str:
    words = [rng.choice(WORDS) for _ in range(rng.randint(2, 6))]
    style = rng.randrange(5)
    text = ("".join(w if i == 0 else w.title() for i, w in enumerate(words)), "_".join(words), "-".join(words), "_".join(words).upper(), "/".join(words))[style]
    tail = rng.choice(("", str(rng.randint(0, 99)), f"_v{rng.randint(1, 9)}", f"-{rng.randint(1990, 2030)}-{rng.randint(1, 12):02d}-{rng.randint(1, 28):02d}", f"{rng.randint(1000, 9999)}"))
    return text + tail


def randomised(rng: random.Random) -> str:
    letters = rng.choice(("0123456789abcdef", "0123456789ABCDEF", ALPHABET[:62], ALPHABET[:64], ALPHABET[26:62], ALPHABET[:26] + ALPHABET[52:62]))
    return "".join(rng.choice(letters) for _ in range(rng.randint(16, 64)))


@lru_cache
def model(samples: int = 6000, seed: int = 11, false_share: float = 0.001) -> tuple[tuple[float, ...], float]:
    """Log-likelihood ratios of character pairs, and the threshold on their mean."""
    rng, n = random.Random(seed), len(ALPHABET)
    kinds = [[randomised(rng) for _ in range(samples)], [ordinary(rng) for _ in range(samples)]]
    logs = []
    for texts in kinds:
        counts = [[0.5] * n for _ in range(n)]
        for t in texts:
            for a, b in zip(t, t[1:], strict=False):
                counts[ALPHABET.index(a)][ALPHABET.index(b)] += 1
        logs.append([math.log(c / sum(row)) for row in counts for c in row])
    ratio = tuple(round(a - b, 4) for a, b in zip(*logs, strict=True))
    mean = lambda t: sum(ratio[ALPHABET.index(a) * n + ALPHABET.index(b)] for a, b in zip(t, t[1:], strict=False)) / (len(t) - 1)
    scores = sorted(mean(t) for t in kinds[1] if len(t) >= 16)
    return ratio, max(0.0, scores[min(len(scores) - 1, int(len(scores) * (1 - false_share)))])


def mean_ratio(value: Column) -> Column:
    ratio, _ = model()
    table = F.split(F.lit(",".join(map(str, ratio))), ",").cast("array<double>")
    codes = F.transform(F.split(value, ""), lambda c: F.instr(F.lit(ALPHABET), c) - 1)
    pairs = lambda c: F.transform(F.sequence(F.lit(1), F.size(c) - 1), lambda i: F.get(table, c[i - 1] * len(ALPHABET) + c[i]))
    return F.aggregate(let(codes, pairs), F.lit(0.0), lambda acc, x: acc + x) / (F.char_length(value) - 1)


def base_spans(text: str) -> Column:
    assign = F.filter(spans(text, ASSIGN, "assign", 0), lambda s: F.char_length(F.regexp_extract(s["value"], ASSIGN, 2)) >= 6)
    return F.concat(assign, spans(text, ACCESS, "access", 1, "AKIA"), spans(text, HEX, "hex", 2))


@shielded
def find_secrets(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs with __base (fixed formats) and __spans (these and what the models add): kind, order, start, end, value."""
    threshold = model()[1]
    df = docs.withColumn("__body", F.coalesce(F.col(text), F.lit("")))
    df = df.withColumns({"__base": base_spans("__body"), "__tokens": spans("__body", TOKEN, "markov", 3)})
    added = F.filter(apart(F.col("__tokens"), F.col("__base")), lambda t: mean_ratio(t["value"]) > threshold)
    return df.withColumn("__spans", F.concat("__base", added)).drop("__body", "__tokens")


@shielded
def redact(docs: DataFrame, text: str = "text", mark: str = "[SECRET]") -> DataFrame:
    """docs with every span replaced by a mark; overlapping spans become one mark."""
    df = find_secrets(docs, text)
    body = F.col(text)
    ordered = F.array_sort(F.transform("__spans", lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"))))
    ends = lambda c: F.array_max(F.transform(c, lambda s: s["end"]))
    merged = let(ordered, lambda o: F.transform(clusters(o), lambda c: F.struct(c[0]["start"].alias("start"), ends(c).alias("end"))))

    def with_gaps(marks: Column) -> Column:
        return F.transform(marks, lambda m, i: F.struct(F.when(i > 0, F.get(marks, i - 1)["end"]).otherwise(F.lit(0)).alias("after"), m["start"].alias("start"), m["end"].alias("end")))

    def block(marks: Column) -> Column:
        """The text of one block of marks; places are counted within it, not from the start of a very long text."""
        first = marks[0]["after"]
        part = F.substring(body, first + 1, F.element_at(marks, -1)["end"] - first)
        return let(part, lambda p: F.array_join(F.transform(marks, lambda m: F.concat(F.substring(p, m["after"] - first + 1, m["start"] - m["after"]), F.lit(mark))), ""))

    whole = lambda marks: F.concat(F.array_join(F.transform(blocks_of(marks), block), ""), F.substring(body, F.element_at(marks, -1)["end"] + 1, F.char_length(body)))
    return df.withColumn(text, F.when(F.size("__spans") > 0, let(let(merged, with_gaps), whole)).otherwise(body)).select(*docs.columns)


def op7_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    by = ("start", "order")
    found = find_secrets(documents(spark, sf_dir, "doc_id", "text"))
    return found.select("doc_id", *[number(F.col("__base"), k).alias(f"n_{k}") for k in ("assign", "access", "hex")], F.sha2(digest(F.col("__base"), by).cast("binary"), 256).alias("base_sha256"), digest(F.col("__spans"), by).alias("spans"))
