"""Quality rules of documents and of their hosts.

Each document is measured by itself; the failures of a host's documents give the host's failure rate, which a beta
prior fitted to all hosts shrinks; a host whose shrunk rate is too high takes its documents with it. Built-in
functions only: no Python runs on the executors.

Defined results: a null or blank text has no words and so fails; null hosts are one host; repeated rows count each by
itself; an empty table gives an empty result; columns other than the three that are named are left alone.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dirloc.llm import common
from dirloc.plans.lineage import cut, stage

WINDOW = 5
SYMBOLS = r"[^#*$%&|<>]+"
#: A host is turned away if over this share of its documents fail, after shrinking.
MAX_HOST_RATE = 0.5
#: Bounds of the prior's weight, in documents.
PRIOR_WEIGHT = (2.0, 1e6)
#: Bytes of hosts' names up to which the hosts turned away are broadcast.
BROADCAST_BYTES = 8 << 20


def _window_hashes(w: str) -> Column:
    """A hash of every WINDOW words in a row."""
    at = F.sequence(F.lit(0), F.size(w) - WINDOW)
    return F.when(F.size(w) >= WINDOW, F.transform(at, lambda i: F.xxhash64(*[F.get(F.col(w), i + k) for k in range(WINDOW)]))).otherwise(F.array().cast("array<bigint>"))


def _repeats(pairs: str) -> Column:
    """Of sorted (hash, position) pairs, the positions whose hash has a neighbour of its own kind, in order."""
    h = lambda k: F.get(F.col(pairs), k)["h"]
    marked = F.transform(pairs, lambda p, k: F.when((p["h"] == h(k + 1)) | ((k > 0) & (p["h"] == h(F.greatest(k - 1, F.lit(0))))), p["i"]))
    return F.sort_array(F.filter(marked, lambda x: x.isNotNull()))


def measures(docs: DataFrame, text: str = "text", *, keep: list[Column], min_words: int = 10, max_repeat_percent: int = 20) -> DataFrame:
    """The columns `keep` with n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words (long) and base_failed.

    Long arrays live in one row only, so nothing here shuffles. The hashes that find repeated windows have 64 bits.
    """
    t = F.coalesce(F.col(text), F.lit(""))
    names = [f"_k{i}" for i in range(len(keep))]
    kept = [k.alias(n) for k, n in zip(keep, names, strict=True)]
    lines = F.filter(F.split(t, "\n", -1), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    df = docs.select(*kept, common.words(F.col(text)).alias("_w"), lines.alias("_l"), F.length(F.regexp_replace(t, SYMBOLS, "")).alias("_s"))
    df = df.select(
        *names,
        F.size("_w").cast("long").alias("n_words"),
        F.length(F.array_join("_w", "")).cast("long").alias("word_chars"),
        F.col("_s").cast("long").alias("n_symbols"),
        (F.size("_l") - F.size(F.array_distinct("_l"))).cast("long").alias("n_dup_lines"),
        _window_hashes("_w").alias("_h"),
    )
    base = [*names, "n_words", "word_chars", "n_symbols", "n_dup_lines"]
    pairs = F.sort_array(F.transform("_h", lambda x, i: F.struct(x.alias("h"), i.alias("i"))))
    df = df.select(*base, F.when(F.size(F.array_distinct("_h")) < F.size("_h"), pairs).alias("_p"))
    df = df.select(*base, F.when(F.col("_p").isNotNull(), _repeats("_p")).alias("_r"))
    gaps = F.transform("_r", lambda p, k: F.least(F.coalesce(F.get(F.col("_r"), k + 1) - p, F.lit(WINDOW)), F.lit(WINDOW)).cast("long"))
    n = F.when(F.size("_r") > 0, F.aggregate(gaps, F.lit(0).cast("long"), lambda a, b: a + b)).otherwise(F.lit(0).cast("long"))
    df = df.select(*base, n.alias("n_repeat_words"))
    failed = (F.col("n_words") < min_words) | (100 * F.col("n_repeat_words") > max_repeat_percent * F.col("n_words"))
    names_out = [docs.select(k).columns[0] for k in keep]
    out = df.select(F.struct(*[F.col(n).alias(o) for n, o in zip(names, names_out, strict=True)], *base[len(names) :], "n_repeat_words", failed.alias("base_failed")).alias("_m"))
    # a filter on what is computed here must not move down into it, where it would be computed anew for each use
    return out.select(F.explode(F.array("_m")).alias("_m")).select("_m.*")


def host_rates(measured: DataFrame, host: str = "source") -> DataFrame:
    """A row for each host: n_docs, n_failed, shrunk_rate.

    The prior's mean is the failure rate of all documents; its weight comes from how much more the hosts' rates vary
    than coin tosses would (method of moments). One row of sums reaches the driver.
    """
    hosts = cut(measured.groupBy(F.col(host).alias("host")).agg(F.count("*").alias("n_docs"), F.sum(F.col("base_failed").cast("long")).alias("n_failed")))
    p = F.col("n_failed") / F.col("n_docs")
    n, f, pp, k = hosts.agg(F.sum("n_docs"), F.sum("n_failed"), F.sum(F.col("n_docs") * p * p), F.count("*")).first()
    mean = f / n if n else 0.0
    coin = mean * (1 - mean)
    excess = pp / n - mean * mean - coin * k / n if n else 0.0
    weight = min(max(coin / excess - 1, PRIOR_WEIGHT[0]), PRIOR_WEIGHT[1]) if excess > 0 else PRIOR_WEIGHT[1]
    return hosts.select("host", "n_docs", "n_failed", ((F.col("n_failed") + mean * weight) / (F.col("n_docs") + weight)).alias("shrunk_rate"))


def judge(docs: DataFrame, *, doc_id: str = "doc_id", host: str = "source", text: str = "text", max_host_rate: float = MAX_HOST_RATE) -> DataFrame:
    """A row for each document: its id, its measures, base_failed, kept, host_rate."""
    measured = cut(measures(docs, text, keep=[F.col(doc_id), F.col(host).alias("_host")]))
    rates = host_rates(measured, "_host").select("host", F.col("shrunk_rate").alias("host_rate"))
    out = measured.join(rates, measured["_host"].eqNullSafe(rates["host"]), "left")
    return out.select(doc_id, "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", (~F.col("base_failed") & (F.col("host_rate") <= max_host_rate)).alias("kept"), "host_rate")


def keep_good(docs: DataFrame, *, host: str = "source", text: str = "text", max_host_rate: float = MAX_HOST_RATE) -> DataFrame:
    """The documents that pass, with their own columns.

    The texts are measured once, and written beside their verdicts; no text is shuffled. The hosts turned away are
    broadcast up to a checked size.
    """
    told = stage(measures(docs, text, keep=[F.struct("*").alias("_row"), F.col(host).alias("_host")]).select(F.when(~F.col("base_failed"), F.col("_row")).alias("_row"), "_host", "base_failed"), "measured")
    bad = cut(host_rates(told, "_host").where(F.col("shrunk_rate") > max_host_rate).select(F.col("host").alias("_bad")))
    size = bad.agg(F.coalesce(F.sum(F.octet_length("_bad") + 16), F.lit(0))).first()[0]
    bad = F.broadcast(bad) if size <= BROADCAST_BYTES else bad
    return told.where(~F.col("base_failed")).join(bad, F.col("_host").eqNullSafe(F.col("_bad")), "left_anti").select("_row.*")
