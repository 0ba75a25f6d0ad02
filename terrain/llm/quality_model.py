"""Quality classifier: a document's own evidence, combined with what is known of its host and path.

1. Evidence: a logistic regression over counts of the text, trained in numpy on a bounded sample of labelled rows
   (`sample` rows, those with the lowest hashes of their ids), scored as one expression over the counts.
2. Site posteriors: the expected number of good documents is summed by path and host (grouped aggregation with partial
   sums, so a hot host costs no more than others). A host's rate is a Beta posterior around the global rate, a path's
   around its host's; the weights of the priors are found from the spread of the rates (method of moments), so sparse
   sites are shrunk towards what is above them.
3. A document's log-odds are its evidence plus `trust` times what its path's rate adds to the global rate.

Host and path come from columns; `split_url` makes both from an address. The site table has a row per path; it is
broadcast where its counted size allows it, and else joined on salted keys, so that no host's documents meet in one task.

Defined results: a null or empty text is scored by its counts of 0; a null host or path is a site of its own; ids may be null
or repeated, a row stands for itself; other columns are ignored; without labels of both kinds the evidence is a fixed
prior rule (share of symbols, repeats and capitals); an empty table gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import BROADCAST_ROWS, settle, written
from .quality_rules import measures

FEATURES = ("log_words", "word_size", "symbols", "symbol_chars", "dup_lines", "repeats", "capitals", "shouts", "variety")
#: Rows that the regression is fitted on at most.
SAMPLE = 20_000
SALTS = 64


def features() -> list[Column]:
    """In the order of FEATURES, from the columns of measures(); each within a bounded range."""
    n, c = F.greatest(F.col("n_words"), F.lit(1)).cast("double"), F.col
    chars = F.greatest(c("word_chars"), F.lit(1)).cast("double")
    return [
        F.log1p(c("n_words").cast("double")) / 10,
        F.least(chars / n / 10, F.lit(3.0)),
        F.least(c("n_symbols") / n, F.lit(2.0)),
        c("n_symbols") / chars,
        c("n_dup_lines") / F.greatest(c("n_lines"), F.lit(1)).cast("double"),
        c("n_repeat_words") / n,
        c("n_capitals") / chars,
        F.least(c("n_shouts") / n, F.lit(2.0)),
        c("n_distinct") / n,
    ]


@dataclass(frozen=True)
class Evidence:
    """Log-odds of a good document: bias + weights . (features - mean) / scale."""

    weights: tuple[float, ...]
    bias: float

    def column(self) -> Column:
        total = F.lit(self.bias)
        for w, f in zip(self.weights, features(), strict=True):
            total = total + F.lit(w) * f
        return F.greatest(F.lit(-12.0), F.least(F.lit(12.0), total))


#: Without labels: symbols, repeats, capitals and shouts speak against a document.
PRIOR = Evidence((0.0, 0.0, -6.0, -20.0, -4.0, -8.0, -8.0, -4.0, 0.0), 4.0)


def fit(x: np.ndarray, y: np.ndarray, ridge: float = 1e-3, rounds: int = 40) -> Evidence:
    """Ridge logistic regression by Newton steps on standardised features."""
    mean, scale = x.mean(0), np.maximum(x.std(0), 1e-6)
    z = np.column_stack([(x - mean) / scale, np.ones(len(x))])
    w = np.zeros(z.shape[1])
    penalty = np.full(z.shape[1], ridge * len(z))
    penalty[-1] = 1e-9
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        step = np.linalg.solve((z * (p * (1 - p) + 1e-6)[:, None]).T @ z + np.diag(penalty), z.T @ (y - p) - penalty * w)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    own = w[:-1] / scale
    return Evidence(tuple(map(float, own)), float(w[-1] - own @ mean))


def train(measured: DataFrame, labels: DataFrame, sample: int = SAMPLE, id_col: str = "doc_id", label: str = "quality") -> Evidence:
    known = labels.select(labels[id_col].alias("doc_id"), labels[label].cast("int").alias("_y")).where("doc_id is not null and _y in (0, 1)").groupBy("doc_id").agg(F.max("_y").alias("_y"))
    chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    rows = measured.select("doc_id", *[f.alias(k) for k, f in zip(FEATURES, features(), strict=True)]).join(F.broadcast(chosen), "doc_id").orderBy(F.xxhash64("doc_id"), "doc_id").limit(2 * sample).toPandas()
    y = rows["_y"].to_numpy(float)
    if len(y) < 20 or y.min() == y.max():
        return PRIOR
    return fit(rows[list(FEATURES)].to_numpy(float), y)


def split_url(url: Column) -> tuple[Column, Column]:
    """Host and first folder of an address."""
    host = F.lower(F.regexp_extract(url, r"^(?:[a-zA-Z][a-zA-Z0-9+.-]*://)?([^/?#]*)", 1))
    return host, F.regexp_extract(url, r"^(?:[a-zA-Z][a-zA-Z0-9+.-]*://)?[^/?#]*/([^/?#]*)/", 1)


def site_rates(scored: DataFrame) -> DataFrame:
    """From rows with host, path and p (the evidence as a probability): a row per path with host_rate, path_rate, global_rate."""
    paths = settle(scored.groupBy("host", "path").agg(F.count(F.lit(1)).cast("double").alias("n"), F.sum("p").alias("good")))
    hosts = paths.groupBy("host").agg(F.sum("n").alias("host_n"), F.sum("good").alias("host_good"))

    def weight(n: str, good: str, rate: Column) -> Column:
        """How many documents a prior counts as: the spread of group rates beyond what chance alone gives, by moments."""
        between = F.sum(F.col(n) * F.pow(F.col(good) / F.col(n) - rate, 2)) / F.sum(n)
        chance = F.avg(rate * (1 - rate)) * F.count(F.lit(1)) / F.sum(n)
        extra = F.greatest(between - chance, F.lit(1e-6))
        return F.least(F.lit(10_000.0), F.greatest(F.lit(5.0), F.avg(rate * (1 - rate)) / extra))

    hosts = settle(hosts)
    one = hosts.agg((F.sum("host_good") / F.sum("host_n")).alias("rate")).first()["rate"]
    global_rate = F.lit(min(max(one if one is not None else 0.5, 1e-6), 1 - 1e-6))
    host_weight = F.lit(hosts.agg(weight("host_n", "host_good", global_rate).alias("w")).first()["w"])
    rate = (F.col("host_good") + host_weight * global_rate) / (F.col("host_n") + host_weight)
    rated = settle(paths.withColumnRenamed("host", "_host").join(hosts.select("host", rate.alias("host_rate")), F.col("_host").eqNullSafe(F.col("host"))).drop("_host"))
    path_weight = F.lit(rated.agg(weight("n", "good", F.col("host_rate")).alias("w")).first()["w"])
    path_rate = (F.col("good") + path_weight * F.col("host_rate")) / (F.col("n") + path_weight)
    return rated.select("host", "path", "n", "host_rate", global_rate.alias("global_rate"), path_rate.alias("path_rate"))


def join_sites(rows: DataFrame, sites: DataFrame) -> DataFrame:
    """rows (with host and path) with their site's rates; sites is settled. Hot sites are salted where a broadcast is too large."""
    own = sites.select(F.col("host").alias("_host"), F.col("path").alias("_path"), "host_rate", "path_rate", "global_rate")
    on = F.col("host").eqNullSafe(F.col("_host")) & F.col("path").eqNullSafe(F.col("_path"))
    if own.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS:
        return rows.join(F.broadcast(own), on, "left").drop("_host", "_path")
    rows = rows.withColumn("_salt", F.pmod(F.xxhash64("doc_id", "evidence"), F.lit(SALTS)).cast("int"))
    own = own.withColumn("_own_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return rows.join(own, on & (F.col("_salt") == F.col("_own_salt")), "left").drop("_host", "_path", "_salt", "_own_salt")


def combined(trust: float) -> Column:
    odds = lambda c: F.log(F.col(c) / (1 - F.col(c)))
    return F.col("evidence") + F.lit(trust) * (odds("path_rate") - odds("global_rate"))


def _probability(c: Column) -> Column:
    return 1 / (1 + F.exp(-c))


def quality_classifier(docs: DataFrame, labels: DataFrame, host: Column, path: Column, threshold: float = 0.5, trust: float = 0.5, id_col: str = "doc_id", text_col: str = "text", sample: int = SAMPLE) -> DataFrame:
    """A row per document: doc_id, host, path, evidence, host_rate, path_rate, score and kept."""
    measured = settle(measures(docs, id_col, text_col, host=host, path=path))
    rows = measured.select("doc_id", "host", "path", train(measured, labels, sample).column().alias("evidence"))
    rates = settle(site_rates(rows.withColumn("p", _probability(F.col("evidence")))))
    rated = join_sites(rows, rates).withColumn("score", _probability(combined(trust)))
    return rated.select("doc_id", "host", "path", "evidence", "host_rate", "path_rate", "score", (F.col("score") >= threshold).alias("kept"))


def good_documents(docs: DataFrame, labels: DataFrame, host: Column, path: Column, threshold: float = 0.5, trust: float = 0.5, id_col: str = "doc_id", text_col: str = "text", sample: int = SAMPLE) -> DataFrame:
    """The rows of docs that the classifier keeps, with all their columns. Rows are written once beside their counts, so texts are
    measured once and never shuffled; what trains and rates reads the counts alone."""
    held = {f"_c{i}": docs[c] for i, c in enumerate(docs.columns)}
    measured = written(measures(docs, id_col, text_col, host=host, path=path, **held))
    evidence = train(measured, labels, sample).column()
    rates = settle(site_rates(measured.select("host", "path", _probability(evidence).alias("p"))))
    kept = join_sites(measured.withColumn("evidence", evidence), rates).where(_probability(combined(trust)) >= threshold)
    return kept.select(*[F.col(f"_c{i}").alias(c) for i, c in enumerate(docs.columns)])
