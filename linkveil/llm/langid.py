"""Language ID by Bayesian evidence fusion.

Text evidence: log-likelihoods of byte trigrams under one model per language, fitted on a bounded sample of labelled
rows (``per_label`` expected rows a language). Declared language: a channel that tells the truth with probability
``declared_trust``. Prior: a host's share of languages, smoothed towards that of its address suffix, and that towards the
share over all rows; the shares are sums of soft decisions by grouped aggregation over all rows, the row's own share taken
out again. The posterior is their product; a row is kept if it has text evidence and the best language reaches
``min_confidence``.

At most ``max_languages`` labels, the most frequent, are languages; other declared ones say nothing, as null does. Rows hold their
evidence as arrays by language, so the plan doesn't grow with the number of languages but for one sum a language.

Defined results: a null, empty or letter-free text has no text evidence, its language is the best of the other evidence
and it isn't kept. A null or unknown declared language says nothing; null hosts and suffixes are a host and a suffix of
their own. Without any labelled row every language is 'und' and nothing is kept. Every row gives a row, repeated ones too;
an empty table gives an empty table; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from linkveil.llm.arrow import narrow, slices
from linkveil.runtime import bounded_broadcast, ship, small_batches, stage

BUCKETS = 1 << 15
LETTERS = bytes(b if b >= 128 or chr(b).isalpha() else 32 for b in range(256))
# Address suffixes that name a language; an undecided suffix is a level of its own.
SUFFIX = r"^(?:[a-z]+://)?[^/?#]*\.([a-z]{2,})(?::\d+)?(?:[/?#]|$)"
PATH = r"^(?:[a-z]+://)?[^/?#]+/([a-z]{2})(?:[/?#-]|$)"
HOST = r"^(?:[a-z]+://)?([^/?#:]+)"


@dataclass(frozen=True)
class TextModel:
    languages: tuple[str, ...]
    logp: np.ndarray  # [bucket, language]


def trigrams(text: str | None) -> np.ndarray:
    """Bucket of every byte trigram of the lower-cased letters of a text; runs of other characters are one blank."""
    plain = b" ".join((text or "").lower().encode("utf-8", "replace").translate(LETTERS).split())
    if not plain:
        return np.zeros(0, np.int64)
    b = np.frombuffer(b" " + plain + b" ", np.uint8).astype(np.uint32)
    code = (b[:-2] << np.uint32(16)) | (b[1:-1] << np.uint32(8)) | b[2:]
    return ((code * np.uint32(2654435761)) >> np.uint32(17)).astype(np.int64)


def fit(labelled: DataFrame, per_label: int = 1500, max_languages: int = 256) -> TextModel:
    """Model of the columns key, text, label. Rows are drawn by a hash of key: about ``per_label`` of each label."""
    ship(labelled.sparkSession)
    known = labelled.where("label is not null and label != ''")
    counts = {r[0]: r[1] for r in known.groupBy("label").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "label").limit(max_languages).collect()}
    languages = tuple(sorted(counts))
    if not languages:
        return TextModel((), np.zeros((BUCKETS, 0), np.float32))
    draw = F.pmod(F.xxhash64(F.col("key"), F.lit("fit")), F.lit(1 << 30)) / float(1 << 30)
    share = F.create_map(*[F.lit(x) for k in languages for x in (k, min(1.0, per_label / counts[k]))])
    sample = known.where(draw < share[F.col("label")]).select("label", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((len(languages), BUCKETS), np.int64)
        for batch in batches:
            for label, text in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                total[languages.index(label)] += np.bincount(trigrams(text), minlength=BUCKETS)
        i, j = np.nonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(i.astype(np.int32)), pa.array(j.astype(np.int32)), pa.array(total[i, j])], ["i", "j", "n"])

    with small_batches(labelled.sparkSession):
        seen = sample.mapInArrow(run, "i int, j int, n long").groupBy("i", "j").agg(F.sum("n").alias("n")).toArrow()  # at most languages x buckets
    table = np.full((BUCKETS, len(languages)), 0.5)
    table[seen["j"].to_numpy(), seen["i"].to_numpy()] += seen["n"].to_numpy()
    return TextModel(languages, np.log(table / table.sum(axis=0)).astype(np.float32))


def log_likelihood(code: np.ndarray, logp: np.ndarray, held: int = 1 << 20) -> np.ndarray:
    """Sum over the trigrams for each language; ``held`` values at a time, however long the text and however many the languages."""
    total, step = np.zeros(logp.shape[1]), max(1, held // max(1, logp.shape[1]))
    for a in range(0, len(code), step):
        total += logp[code[a : a + step]].sum(axis=0, dtype=np.float64)
    return total


def text_evidence(rows: DataFrame, model: TextModel, weight: float = 1 / 3) -> DataFrame:
    """Columns key, host, suffix, declared, grams, ll (log-likelihood of each language, best 0); overlapping trigrams
    count by ``weight``."""
    ship(rows.sparkSession)
    shared = rows.sparkSession.sparkContext.broadcast(model.logp)
    n = len(model.languages)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        logp = shared.value
        for batch in slices(batches):
            grams, out = [], np.zeros((batch.num_rows, n))
            for i, text in enumerate(batch.column("text").to_pylist()):
                code = trigrams(text)
                grams.append(len(code))
                out[i] = log_likelihood(code, logp)
            out = (out - out.max(axis=1, keepdims=True)) * weight if n else out
            ll = pa.ListArray.from_arrays(pa.array(np.arange(batch.num_rows + 1, dtype=np.int32) * n), pa.array(out.ravel()))
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("key", "host", "suffix", "declared")), pa.array(grams, pa.int64()), ll], ["key", "host", "suffix", "declared", "grams", "ll"])

    return rows.select("key", "host", "suffix", "declared", "text").mapInArrow(run, "key long, host string, suffix string, declared string, grams long, ll array<double>")


def _softmax(logs: Column) -> Column:
    """Shares of an array of logarithms."""
    weights = F.transform(logs, lambda x: F.exp(x - F.array_max(logs)))
    return F.transform(weights, lambda w: w / F.aggregate(weights, F.lit(0.0), lambda a, x: a + x))


def fuse(evidence: DataFrame, languages: tuple[str, ...], declared_trust: float = 0.9, host_weight: float = 20.0, suffix_weight: float = 50.0, min_confidence: float = 0.5, broadcast_hosts: int = 50_000) -> DataFrame:
    """Columns key, lang, confidence, grams, kept."""
    n = len(languages)
    if not n:
        return evidence.select("key", F.lit("und").alias("lang"), F.lit(0.0).alias("confidence"), "grams", F.lit(False).alias("kept"))
    known = F.coalesce(F.array_contains(F.lit(list(languages)), F.col("declared")), F.lit(False))
    right, wrong = F.log(F.lit(declared_trust)), F.log(F.lit((1 - declared_trust) / max(1, n - 1)))
    said = lambda x: F.when(known, F.when(F.col("declared") == x, right).otherwise(wrong)).otherwise(0.0)
    own = evidence.withColumns({"host": F.coalesce("host", F.lit("")), "suffix": F.coalesce("suffix", F.lit(""))})
    own = own.withColumn("e", F.zip_with("ll", F.lit(list(languages)), lambda a, x: a + said(x))).withColumn("r", _softmax(F.col("e")))
    add = lambda name, of: F.array(*[F.sum(F.col(of)[i]) for i in range(n)]).alias(name)
    total = lambda a: F.aggregate(a, F.lit(0.0), lambda x, y: x + y)
    hosts = stage(own.groupBy("suffix", "host").agg(add("s", "r")), "hosts")
    suffixes = hosts.groupBy("suffix").agg(add("u", "s"))
    every = hosts.agg(add("s", "s"), F.count("*").alias("n")).first()
    sums = [x or 0.0 for x in every["s"]]
    share = F.lit([(x + 1.0) / (sum(sums) + n) for x in sums])
    levels = suffixes.withColumn("t", total(F.col("u"))).select("suffix", F.zip_with("u", share, lambda u, x: (u + suffix_weight * x) / (F.col("t") + suffix_weight)).alias("q"))
    priors = hosts.join(bounded_broadcast(levels, every["n"], broadcast_hosts), "suffix").withColumn("t", total(F.col("s")))
    joined = own.join(bounded_broadcast(priors, every["n"], broadcast_hosts), ["suffix", "host"])
    # the row's own share is taken out of its host's
    zero = F.lit(0.0)
    counted = F.zip_with("s", "r", lambda s, r: F.greatest(zero, s - r))
    scale = F.greatest(zero, F.col("t") - 1.0) + host_weight
    prior = F.zip_with(counted, F.col("q"), lambda c, q: (c + host_weight * q) / scale)
    posterior = _softmax(F.zip_with("e", prior, lambda e, x: e + F.log(x)))
    named = F.array_max(F.transform(posterior, lambda x, i: F.struct(x.alias("p"), (-i).alias("o"))))
    kept = (F.col("grams") > 0) & (F.col("best.p") >= min_confidence)
    return joined.withColumn("best", named).select("key", F.get(F.lit(list(languages)), -F.col("best.o")).alias("lang"), F.col("best.p").alias("confidence"), "grams", kept.alias("kept"))


def document_rows(docs: DataFrame) -> DataFrame:
    """Documents: the source stands for the host, the lang column for the declared language; they have no address."""
    named = narrow(docs, key="doc_id", host="source", declared="lang", text="text")
    return named.withColumn("suffix", F.lit(None).cast("string"))


def page_rows(pages: DataFrame) -> DataFrame:
    """Pages: host and suffix of the address (top-level domain and language path), language declared in the markup."""
    url, html = F.lower(F.col("url")), F.col("html")
    plain = F.regexp_replace(html, r"(?is)<(script|style)\b.*?</\1\s*>|<!--.*?-->|<[^>]*>", " ")
    declared = F.nullif(F.lower(F.regexp_extract(html, r"""(?is)<html\b[^>]*?\blang\s*=\s*["']?([a-z]{2,3})""", 1)), F.lit(""))
    named = narrow(pages, key="page_id", url="url", html="html")
    return named.select("key", F.regexp_extract(url, HOST, 1).alias("host"), F.concat_ws("/", F.regexp_extract(url, SUFFIX, 1), F.regexp_extract(url, PATH, 1)).alias("suffix"), declared.alias("declared"), plain.alias("text"))


def identify(rows: DataFrame, model: TextModel, **options) -> DataFrame:
    """Language of every row of (key, host, suffix, declared, text)."""
    with small_batches(rows.sparkSession):
        # dealt to files of the session's size: a task's own share is a small part of the text it reads
        evidence = stage(text_evidence(rows, model).hint("rebalance", "key"), "text_evidence")
    return fuse(evidence, model.languages, **options)


def identify_documents(docs: DataFrame, per_label: int = 1500, **options) -> DataFrame:
    """Fit on a bounded sample of the table's own labels, then identify all its rows."""
    rows = document_rows(docs)
    return identify(rows, fit(rows.withColumnRenamed("declared", "label"), per_label), **options)
