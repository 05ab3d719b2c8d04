"""Quality rules: two fixed rules, then robust multivariate outliers by the minimum covariance determinant.

Each document gives counts and a vector of transformed statistics: the log of its mean word length, and rates under the
arcsine root, whose sampling variance is 1/4n whatever the rate. Documents that pass the fixed rules are pooled by language
and source, by language, and all together. Per pool:

- four starts: medians with median deviations; the covariance of the tanh of the scaled statistics; of their spatial signs; of
  the half of the rows nearest to the medians;
- from each start, concentration steps: the ``support`` share of rows with the smallest Mahalanobis distance gives the next mean
  and covariance; after the first step the two starts of least determinant go on;
- the start whose covariance ends with the least determinant is taken, and reweighted once.

A variance is never taken below the mean sampling variance of the pool's own documents, as most documents have no symbols or
repeats at all; and a share d/(n+d) of a pool's correlations is given up, so that few rows give a regular matrix. A
pool's estimate counts by the rows it was made of; that of its language counts as ``prior_rows`` rows more, and that of the table as
as many more of each language; so small pools lean on larger ones, by degrees. A document's distance uses its own sampling variance where that is larger
than its pool's variance. It is rejected beyond the chi-square quantile ``cutoff``, the share of normal documents that stay.

Every step covers all rows of all pools in two aggregations with map-side combine (counts by bin for the quantile, then sums), so
a pool of any size is never collected.

Defined results: a null or empty text has no words and fails the fixed rules. Null languages and sources are pools of their
own. Every row gives a row, repeated ones too; an empty table gives an empty table; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import asin, exp, lgamma, log, sqrt

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from linkveil.llm.arrow import WHITE_BYTES, narrow, slices
from linkveil.runtime import bounded_broadcast, ship, stage

SYMBOLS = "#*$%&|<>"  # fixed value
FEATURES = ("log_word_length", "symbol_rate", "dup_line_rate", "repeat_rate", "upper_rate", "digit_word_rate", "mark_rate")
D = len(FEATURES)
XS, VS = [f"x{i}" for i in range(D)], [f"v{i}" for i in range(D)]
WIDTH = 0.001  # of the bins in which quantiles of statistics, and of log(1 + distance), are taken
LEAST = 1e-6  # of a sampling variance, against rounding
STARTS = 4
REWEIGHT = 0.975  # quantile within which rows enter the reweighted estimate

CAPITALS, DIGITS = b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789"
MARKS = bytes(b for b in range(33, 127) if not chr(b).isalnum())
NEITHER = bytes(b for b in range(256) if b not in WHITE_BYTES + DIGITS)


def repeated_words(words: list[bytes]) -> int:
    """Words in 3-word windows that are found twice or more in the text."""
    seen: set = set()
    again: set = set()
    grams = list(zip(words, words[1:], words[2:], strict=False))
    for gram in grams:
        (again if gram in seen else seen).add(gram)
    if not again:
        return 0
    at = np.flatnonzero(np.fromiter((g in again for g in grams), bool, len(grams)))
    hit = np.zeros(len(words), bool)
    for k in range(3):
        hit[at + k] = True
    return int(hit.sum())


def counts(text: str | None) -> tuple[int, ...]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words; lines with a word, ASCII capitals, words with a digit, ASCII
    marks, bytes in words and the sum of the squares of their lengths in bytes."""
    text = text or ""
    raw = text.encode()
    words = raw.split()
    lines = [x for x in raw.split(b"\n") if x and not x.isspace()]
    size = len(raw)
    without = lambda chars: len(raw.translate(None, chars))
    white = size - without(WHITE_BYTES)
    lengths = np.fromiter(map(len, words), np.int64, len(words))
    base = len(words), len(text) - white, sum(map(text.count, SYMBOLS)), len(lines) - len(set(lines)), repeated_words(words)
    return *base, len(lines), size - without(CAPITALS), len(raw.translate(None, NEITHER).split()), size - without(MARKS), size - white, int((lengths * lengths).sum())


def features(c: tuple[int, ...]) -> tuple[float, ...]:
    """The statistics, then their sampling variances. Repeated words come in passages, so their rate counts by lines."""
    n, chars, symbols, dups, repeats, lines, capitals, digits, marks, size, squares = c
    if not n:
        return (0.0,) * D + (1.0,) * D
    rate = lambda k, m: asin(sqrt(min(1.0, k / m)))
    xs = log(chars / n), rate(symbols, n), rate(dups, lines), rate(repeats, n), rate(capitals, chars), rate(digits, n), rate(marks, chars)
    vs = (n * squares / size**2 - 1) / n, 1 / n / 4, 1 / lines / 4, 1 / lines / 4, 1 / chars / 4, 1 / n / 4, 1 / chars / 4
    return xs + tuple(max(LEAST, v) for v in vs)


COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
STATS = "doc_id long, lang string, source string, " + ", ".join(f"{c} long" for c in COUNTS) + ", " + ", ".join(f"{c} double" for c in XS + VS)


def document_stats(docs: DataFrame) -> DataFrame:
    """The counts, the statistics x0, x1, ... and their sampling variances v0, v1, ... of every row."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            found = [counts(x) for x in batch.column("text").to_pylist()]
            own = [pa.array(c, pa.int64()) for c in list(zip(*found, strict=True))[: len(COUNTS)]]
            xs = [pa.array(c, pa.float64()) for c in zip(*map(features, found), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(c) for c in ("doc_id", "lang", "source")] + own + xs, ["doc_id", "lang", "source", *COUNTS, *XS, *VS])

    return narrow(docs, doc_id="doc_id", lang="lang", source="source", text="text").mapInArrow(run, STATS)


def chi2_cdf(x: float, k: int) -> float:
    """Lower regularised gamma function of k/2 and x/2, by its series."""
    a, z = k / 2, x / 2
    if z <= 0:
        return 0.0
    term = total = 1 / a
    for n in range(1, 1000):
        term *= z / (a + n)
        total += term
        if term < 1e-16 * total:
            break
    return min(1.0, total * exp(a * log(z) - z - lgamma(a)))


def chi2_quantile(p: float, k: int) -> float:
    low, high = 0.0, 10.0 * k + 400.0
    for _ in range(200):
        mid = (low + high) / 2
        low, high = (mid, high) if chi2_cdf(mid, k) < p else (low, mid)
    return high


def _total(terms: list[Column]) -> Column:
    return sum(terms[1:], terms[0])


def _distance() -> Column:
    """Squared Mahalanobis distance to ``mean`` with the inverse covariance in array ``inv`` (row by row)."""
    off = [F.col(x) - F.col("mean")[i] for i, x in enumerate(XS)]
    return _total([(1 if i == j else 2) * F.col("inv")[i * D + j] * off[i] * off[j] for i in range(D) for j in range(i, D)])


def _moments(of: list[Column]) -> list[Column]:
    first = [F.sum(x).alias(f"s{i}") for i, x in enumerate(of)]
    second = [F.sum(of[i] * of[j]).alias(f"s{i}_{j}") for i in range(D) for j in range(i, D)]
    return [F.count("*").alias("n"), *first, *second]


def regular(cov: np.ndarray, least: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Covariances with variances raised to ``least`` and a share d/(n+d) of the correlations given up."""
    share = (D / (n + D))[:, None, None]
    variance = np.einsum("nii->ni", cov)
    whole = (1 - share) * cov
    whole[:, range(D), range(D)] = np.maximum(variance, least)
    return whole


def _sums(x: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """n, means and mean products of a batch of moments."""
    n = x.column("n").to_numpy().astype(float)
    mean = np.stack([x.column(f"s{i}").to_numpy() / n for i in range(D)], 1)
    both = np.empty((len(n), D, D))
    for i in range(D):
        for j in range(i, D):
            both[:, i, j] = both[:, j, i] = x.column(f"s{i}_{j}").to_numpy() / n
    return n, mean, both


def _lists(x: pa.RecordBatch, name: str, *shape: int) -> np.ndarray:
    return np.array(x.column(name).to_pylist(), float).reshape(x.num_rows, *shape)


ESTIMATE = "pool string, start int, n long, least array<double>, mean array<double>, cov array<double>, inv array<double>, logdet double"


def _estimates(x: pa.RecordBatch, start: np.ndarray, n: np.ndarray, least: np.ndarray, mean: np.ndarray, cov: np.ndarray) -> pa.RecordBatch:
    inv = np.linalg.inv(cov)
    flat = [pa.array(list(m.reshape(len(n), -1)), pa.list_(pa.float64())) for m in (least, mean, cov, inv)]
    return pa.RecordBatch.from_arrays([x.column("pool"), pa.array(start, pa.int32()), pa.array(n.astype(np.int64)), *flat, pa.array(np.linalg.slogdet(cov)[1])], ["pool", "start", "n", "least", "mean", "cov", "inv", "logdet"])


def _first(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Starts from the moments of scaled rows: ``start`` 0 takes none of them, 1 and 3 their covariance, 2 their mean products."""
    for x in batches:
        n, mean, both = _sums(x)
        start, sd, centre, least = x.column("start").to_numpy(), _lists(x, "sd", D), _lists(x, "centre", D), _lists(x, "least", D)
        shape = np.where((start == 2)[:, None, None], both * D, both - mean[:, :, None] * mean[:, None, :])
        shape[start == 0] = np.eye(D)
        at = np.where((start == 3)[:, None], centre + sd * mean, centre)
        yield _estimates(x, start, n, least, at, regular(shape * sd[:, :, None] * sd[:, None, :], least, n))


def _next(scale: float):
    """From the moments of the nearest rows to the next mean and covariance."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for x in batches:
            n, mean, both = _sums(x)
            least = _lists(x, "least", D)
            cov = (both - mean[:, :, None] * mean[:, None, :]) * scale
            yield _estimates(x, x.column("start").to_numpy(), n, least, mean, regular(cov, least, n))

    return run


def _quantile(bins: DataFrame, keys: list[str], share: float) -> DataFrame:
    """Columns keys..., at: the first bin up to which ``share`` of the rows (keys..., bin) lie.

    Rows are counted by bin with map-side combine; what a pool then holds is bounded by its bins.
    """
    counted = bins.groupBy(*keys, "bin").agg(F.count("*").alias("n"))
    whole = Window.partitionBy(*keys)
    run = F.sum("n").over(whole.orderBy("bin").rowsBetween(Window.unboundedPreceding, 0))
    placed = counted.select(*keys, "bin", run.alias("run"), F.sum("n").over(whole).alias("all"))
    return placed.where(F.col("run") >= share * F.col("all")).groupBy(*keys).agg(F.min("bin").alias("at"))


def _bin(of: Column) -> Column:
    return F.floor(of / WIDTH)


def _best(estimates: DataFrame, many: int) -> DataFrame:
    """The ``many`` starts of least determinant of each pool."""
    order = Window.partitionBy("pool").orderBy("logdet", "start")
    return estimates.withColumn("_n", F.row_number().over(order)).where(F.col("_n") <= many).drop("_n")


def robust_estimates(rows: DataFrame, pools: int, support: float, steps: int) -> DataFrame:
    """Columns of ``ESTIMATE`` for every pool of ``rows`` (pool, x0, ..., v0, ...), of which there are ``pools`` at most."""
    small = lambda df: bounded_broadcast(df, pools * STARTS, 100_000)

    def medians(of: DataFrame, values: list[Column], name: str) -> DataFrame:
        one = F.explode(F.array(*[F.struct(F.lit(i).alias("i"), _bin(v).alias("bin")) for i, v in enumerate(values)])).alias("x")
        found = _quantile(of.select("pool", one).select("pool", "x.i", "x.bin"), ["pool", "i"], 0.5)
        return found.groupBy("pool").agg(F.array(*[F.max(F.when(F.col("i") == i, (F.col("at") + 0.5) * WIDTH)) for i in range(D)]).alias(name))

    centre = medians(rows, [F.col(x) for x in XS], "centre").join(rows.groupBy("pool").agg(F.array(*[F.avg(v) for v in VS]).alias("least")), "pool")
    centre = stage(centre, "centres")
    off = rows.join(small(centre), "pool")
    spread = medians(off, [F.abs(F.col(x) - F.col("centre")[i]) for i, x in enumerate(XS)], "mad")
    sd = F.transform(F.arrays_zip("mad", "least"), lambda p: F.sqrt(F.greatest(F.pow(1.4826 * p["mad"], 2), p["least"])))
    centre = stage(centre.join(small(spread), "pool").select("pool", "centre", "least", sd.alias("sd")), "scales")

    z = rows.join(small(centre), "pool").select("pool", *[((F.col(x) - F.col("centre")[i]) / F.col("sd")[i]).alias(x) for i, x in enumerate(XS)])
    z = z.withColumn("norm", F.sqrt(_total([F.pow(x, 2) for x in XS])))
    bound = _quantile(z.select("pool", _bin(F.log1p("norm")).alias("bin")), ["pool"], 0.5)
    z = z.join(small(bound), "pool").withColumn("start", F.explode(F.sequence(F.lit(0), F.lit(STARTS - 1))))
    z = z.where((F.col("start") != 3) | (_bin(F.log1p("norm")) <= F.col("at")))
    taken = [F.when(F.col("start") == 1, F.tanh(x)).when(F.col("start") == 2, F.col(x) / F.greatest("norm", F.lit(1e-12))).otherwise(F.col(x)) for x in XS]
    firsts = z.groupBy("pool", "start").agg(*_moments(taken)).join(small(centre), "pool")
    now = stage(firsts.mapInArrow(_first, ESTIMATE), "estimates")

    q = chi2_quantile(support, D)
    shrunk = support / chi2_cdf(q, D + 2)  # the covariance of the nearest rows is too small by this factor
    bin_of = _bin(F.log1p("d2"))
    key = ["pool", "start"]
    for step in range(steps):
        near = rows.join(small(now.select(*key, "mean", "inv")), "pool").withColumn("d2", _distance())
        limit = _quantile(near.select(*key, bin_of.alias("bin")), key, support)
        kept = near.withColumn("bin", bin_of).join(small(limit), key).where("bin <= at")
        sums = kept.groupBy(*key).agg(*_moments([F.col(x) for x in XS])).join(small(now.select(*key, "least")), key)
        now = _best(stage(sums.mapInArrow(_next(shrunk), ESTIMATE), "estimates"), 1 if step == steps - 1 else 2)
    last = chi2_quantile(REWEIGHT, D)
    near = rows.join(small(now.select(*key, "mean", "inv")), "pool").where(_distance() <= last)
    sums = near.groupBy(*key).agg(*_moments([F.col(x) for x in XS])).join(small(now.select(*key, "least")), key)
    return sums.mapInArrow(_next(REWEIGHT / chi2_cdf(last, D + 2)), ESTIMATE)


def lean(upper: DataFrame, lower: DataFrame, key: str, prior_rows: float) -> DataFrame:
    """The estimates of ``lower`` (pool, n, mean, cov, and ``key``, the pool of ``upper`` around it) with ``prior_rows`` rows more of ``upper``."""
    w = F.col("n") / (F.col("n") + F.lit(float(prior_rows)))
    mix = lambda a, b: F.zip_with(a, b, lambda x, y: w * x + (1 - w) * y)
    above = upper.select(F.col("pool").alias(key), F.col("mean").alias("_mean"), F.col("cov").alias("_cov"))
    return lower.join(above, key).select(*[c for c in lower.columns if c not in ("mean", "cov")], mix("mean", "_mean").alias("mean"), mix("cov", "_cov").alias("cov"))


def squared_distances(x: np.ndarray, v: np.ndarray, mean: np.ndarray, cov: np.ndarray) -> np.ndarray:
    """Mahalanobis distances of rows; a row's own sampling variances ``v`` are the least variances."""
    own = cov.copy()
    own[:, range(D), range(D)] = np.maximum(np.einsum("nii->ni", cov), v)
    off = x - mean
    return np.einsum("ni,ni->n", off, np.linalg.solve(own, off[:, :, None])[:, :, 0])


def _judged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names = ("doc_id", *COUNTS, "base_failed", "lang", "source")
    for x in batches:
        if not x.num_rows:
            continue
        of = lambda cols: np.stack([x.column(c).to_numpy() for c in cols], 1)  # noqa: B023, E731
        judged = np.flatnonzero([not b for b in x.column("base_failed").to_pylist()])
        distance = np.full(x.num_rows, np.nan)
        if len(judged):
            part = x.take(pa.array(judged))
            distance[judged] = squared_distances(of(XS)[judged], of(VS)[judged], _lists(part, "mean", D), _lists(part, "cov", D, D))
        yield pa.RecordBatch.from_arrays([*(x.column(c) for c in names), pa.array(distance, mask=np.isnan(distance))], [*names, "distance"])


def judge(docs: DataFrame, cutoff: float = 0.999, support: float = 0.75, steps: int = 3, prior_rows: float = 200.0) -> DataFrame:
    """The five counts, base_failed, distance (squared, null if base_failed) and kept, for every row."""
    base = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    name = lambda *cols: F.to_json(F.struct(*[F.coalesce(F.to_json(F.struct(c)), F.lit("")).alias(c) for c in cols]))
    keyed = document_stats(docs).withColumns({"base_failed": base, "fine": name("lang", "source"), "coarse": name("lang")})
    stats = stage(keyed, "document_stats")
    good = stats.where("not base_failed")
    rows = good.select(F.explode(F.array("fine", "coarse", F.lit("all"))).alias("pool"), *XS, *VS)
    pools = good.select("fine", "coarse").distinct()
    many = pools.count()
    found = stage(robust_estimates(rows, 2 * many + 1, support, steps).select("pool", "n", "mean", "cov"), "pool_estimates")
    every = found.where("pool = 'all'")
    langs = found.join(pools.select(F.col("coarse").alias("pool")).distinct(), "pool").withColumn("top", F.lit("all"))
    langs = lean(every, langs, "top", prior_rows)
    fine = lean(langs, found.join(pools.withColumnRenamed("fine", "pool"), "pool"), "coarse", prior_rows)
    fine = stage(fine.select(F.col("pool").alias("fine"), "mean", "cov"), "pool_estimates")
    judged = stats.join(bounded_broadcast(fine, many, 100_000), "fine", "left")
    schema = "doc_id long, " + ", ".join(f"{c} long" for c in COUNTS) + ", base_failed boolean, lang string, source string, distance double"
    judged = judged.select("doc_id", *COUNTS, "base_failed", "lang", "source", *XS, *VS, "mean", "cov").mapInArrow(_judged, schema)
    kept = ~F.col("base_failed") & (F.col("distance") <= chi2_quantile(cutoff, D))
    return judged.select("doc_id", *COUNTS, "base_failed", kept.alias("kept"), "distance", "lang", "source")
