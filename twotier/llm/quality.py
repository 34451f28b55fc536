"""Quality rules with risk-controlled thresholds.

Each text gets signals of badness between 0 and 1. On one half of the labelled documents (dealt by a stable hash) the
cutoff of every rule is chosen for each stratum (the language); on the other half the union of the rules is certified:
its cutoffs start far on the lenient side and move together towards the chosen ones as long as an exact binomial test
shows, at a level corrected for the number of strata, that at most ``risk`` of the good documents are rejected. The
tests of a stratum form a fixed sequence that ends at its first failure, so they need no further correction. To a
stratum that cannot be certified only the fixed base rules apply.

All labelled documents take part. What reaches the driver are histograms of at most ``MOST_STRATA`` strata x rules x ``BINS``.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twotier.llm.common import Scratch, documents, durable, lean, stable_hash

BINS = 64
#: Rules by the signal they read; a document is rejected from a cutoff upwards.
SIGNALS = ("symbols", "capitals", "repeated_lines", "repeated_words", "monotony", "short_words", "long_words")
#: What rejecting a good document costs against rejecting a bad one, where cutoffs are chosen.
PENALTY = 20
#: Strata with enough labels for a test, at most.
MOST_STRATA = 10_000
MEASURES = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, " + ", ".join(f"{s} int" for s in SIGNALS)

_SPACES = b" \t\n\x0b\x0c\r"
_SYMBOLS = b"#*$%&|<>"
_CAPITALS = bytes(range(65, 91))


def measure(text: str | None) -> tuple[int, ...]:
    """Counts and binned signals of one text (see ``MEASURES``); a null text has no words."""
    text = text or ""
    raw = text.encode("utf-8", "replace")
    words = raw.split()
    n = len(words)
    spaces = len(raw) - len(raw.translate(None, _SPACES))
    symbols = len(raw) - len(raw.translate(None, _SYMBOLS))
    capitals = len(raw) - len(raw.translate(None, _CAPITALS))
    chars = len(text) - spaces
    lines = [x for x in raw.split(b"\n") if x.strip()]
    dup_lines = len(lines) - len(set(lines))
    repeated = 0
    windows = list(zip(words, words[1:], words[2:], strict=False))
    if len(set(windows)) < len(windows):
        often = Counter(windows)
        upto = 0  # words before this place are counted
        for i, window in enumerate(windows):
            if often[window] > 1:
                repeated += i + 3 - max(i, upto)
                upto = i + 3
    shares = (symbols / n, capitals / chars, dup_lines / len(lines), repeated / n, 1 - len(set(words)) / n, 1 - chars / n / 10, chars / n / 20) if n else (0,) * len(SIGNALS)
    return n, chars, symbols, dup_lines, repeated, *[max(0, min(BINS, int(x * BINS))) for x in shares]


def measures(texts: F.Column) -> F.Column:
    names = [x.split()[0] for x in MEASURES.split(", ")]

    @F.pandas_udf(MEASURES)
    def counted(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        for batch in lean(batches):
            yield pd.DataFrame([measure(t) for t in batch], columns=names)

    return counted(texts)


def measured(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", stratum_col: str = "lang") -> DataFrame:
    """``doc_id, stratum`` and the counts and signals of every row; a null stratum is the empty string."""
    out = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(stratum_col).cast("string"), F.lit("")).alias("stratum"), measures(F.col(text_col)).alias("m"))
    return out.select("doc_id", "stratum", "m.*")


def base_failed() -> F.Column:
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def at_most(k: int, n: int, p: float) -> float:
    """P(X <= k) of a binomial variable, exactly but for rounding."""
    if n == 0:
        return 1.0
    logs = [math.lgamma(n + 1) - math.lgamma(i + 1) - math.lgamma(n - i + 1) + i * math.log(p) + (n - i) * math.log1p(-p) for i in range(min(k, n) + 1)]
    top = max(logs)
    return min(1.0, math.exp(top) * sum(math.exp(x - top) for x in logs))


def choose(bad: list[int], good: list[int]) -> int:
    """The cutoff with the best balance of rejected bad and good documents by bin; ``BINS + 1`` where none is better than no rule."""
    best, cut, b, g = 0, BINS + 1, 0, 0
    for k in range(BINS, 0, -1):
        b, g = b + bad[k], g + good[k]
        if b - PENALTY * g > best:
            best, cut = b - PENALTY * g, k
    # midway into the empty bins below, where nothing was seen on either side
    while cut <= BINS and cut > 1 and not bad[cut - 1] and not good[cut - 1] and any(good[: cut - 1]):
        low = max((i for i in range(cut) if bad[i] or good[i]), default=0)
        return cut - (cut - low) // 2
    return cut


def calibrate(features: DataFrame, labels: DataFrame, risk: float = 0.03, delta: float = 0.05) -> DataFrame:
    """Certified cutoffs: a row for each certified stratum, ``stratum, cuts array<int>``.

    ``labels`` has ``doc_id, quality`` (1 good, 0 bad; other values and nulls take no part, nor do documents with both).
    A document counts once, however often it or its label is repeated, and not at all if the base rules reject it. With
    probability ``1 - delta`` no stratum rejects more than ``risk`` of its good documents. A stratum that fails its test,
    or has too few held-out documents for any, has no row: only the base rules apply to it. No labels: no cutoffs.
    """
    known = labels.where("quality in (0, 1)").groupBy(F.col("doc_id").alias("labelled")).agg(F.min("quality").alias("least"), F.max("quality").alias("most")).where("least = most")
    rows = features.where(~base_failed()).join(known, F.col("doc_id") == F.col("labelled"))
    rows = rows.select("doc_id", "stratum", (F.col("least") == 1).alias("good"), (stable_hash(F.col("doc_id")) % 2 == 0).alias("training"), *SIGNALS).dropDuplicates(["doc_id", "stratum", *SIGNALS])
    with Scratch() as tmp:
        return _calibrated(tmp.durable(rows, "quality-labelled"), risk, delta)


def _calibrated(rows: DataFrame, risk: float, delta: float) -> DataFrame:
    spark = rows.sparkSession
    least = math.ceil(math.log(delta) / math.log1p(-risk))  # fewer cannot pass even without an error
    enough = rows.where("good and not training").groupBy("stratum").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= least).select("stratum").limit(MOST_STRATA + 1)
    strata = sorted(r["stratum"] for r in enough.collect())
    if len(strata) > MOST_STRATA:
        raise ValueError(f"more than {MOST_STRATA} strata with labels; name a coarser column")
    rows = rows.join(F.broadcast(spark.createDataFrame([(s,) for s in strata], "stratum string")), "stratum")

    bins = F.explode(F.array(*[F.struct(F.lit(i).alias("rule"), F.col(s).alias("bin")) for i, s in enumerate(SIGNALS)]))
    counts: dict[tuple, list[int]] = {}
    for r in rows.where("training").select("stratum", "good", bins.alias("b")).groupBy("stratum", "good", "b.rule", "b.bin").count().collect():
        counts.setdefault((r["stratum"], r["rule"], r["good"]), [0] * (BINS + 1))[r["bin"]] += r["count"]
    none = [0] * (BINS + 1)
    chosen = {s: [choose(counts.get((s, i, False), none), counts.get((s, i, True), none)) for i in range(len(SIGNALS))] for s in strata}

    def margin(cuts: F.Column) -> F.Column:  # the document is rejected by cutoffs that are up to this much more lenient
        return F.greatest(*[F.when(cuts[i] <= BINS, F.col(s) - cuts[i]).otherwise(-BINS) for i, s in enumerate(SIGNALS)])

    table = spark.createDataFrame([(s, chosen[s]) for s in strata], "s string, cuts array<int>")
    held = rows.where("good and not training").join(F.broadcast(table), F.col("stratum") == F.col("s")).select("s", margin(F.col("cuts")).alias("margin"))
    seen: dict[str, Counter] = {}
    for r in held.groupBy("s", "margin").count().collect():
        seen.setdefault(r["s"], Counter())[r["margin"]] += r["count"]

    certified: dict[str, list[int]] = {}
    for s in strata:
        shift = certify(seen.get(s, Counter()), risk, delta / len(strata))
        if shift is not None:
            certified[s] = [c + shift if c <= BINS else c for c in chosen[s]]
    return spark.createDataFrame(sorted(certified.items()), "stratum string, cuts array<int>")


def certify(margins: Counter, risk: float, delta: float) -> int | None:
    """How much more lenient than chosen the cutoffs of a stratum must be: good held-out documents by their margin, tested from the most lenient shift on until a test fails."""
    n, shift = margins.total(), None
    for k in range(BINS, -1, -1):
        errors = sum(c for m, c in margins.items() if m >= k)
        if n == 0 or at_most(errors, n, risk) > delta:
            break
        shift = k
    return shift


def judge(features: DataFrame, cutoffs: DataFrame) -> DataFrame:
    """``features`` with ``base_failed`` and ``kept``."""
    known = F.broadcast(cutoffs.select(F.col("stratum").alias("s"), "cuts"))  # a row for each of at most MOST_STRATA strata
    rows = features.join(known, F.col("stratum") == F.col("s"), "left")
    rejected = F.exists(F.arrays_zip(F.array(*[F.col(s) for s in SIGNALS]).alias("bin"), F.col("cuts").alias("cut")), lambda x: x["bin"] >= x["cut"])
    return rows.withColumn("base_failed", base_failed()).withColumn("kept", ~F.col("base_failed") & ~F.coalesce(rejected, F.lit(False))).drop("s", "cuts")


def quality(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Verdict on every row; null texts have no words and fail the base rules. Repeated rows get the same verdict."""
    features = durable(measured(docs), "quality-features")
    return judge(features, calibrate(features, labels))


def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of ``docs`` that are kept, their columns as they were; the text is measured in place, so it is not shuffled."""
    with Scratch() as tmp:
        cutoffs = calibrate(tmp.durable(measured(docs), "quality-features"), labels)
    row = docs.select(F.struct(*docs.columns).alias("row"), F.coalesce(F.col("lang").cast("string"), F.lit("")).alias("stratum"), measures(F.col("text")).alias("m"))
    return judge(row.select("row", "stratum", "m.*"), cutoffs).where("kept").select("row.*")


def op8_quality_rules(spark, sf_dir):
    out = quality(documents(spark, sf_dir), documents(spark, sf_dir, "labels"))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")
