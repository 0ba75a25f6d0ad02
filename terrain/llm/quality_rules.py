"""Quality rules by weak supervision: rules vote or abstain, expectation-maximisation finds
how far each can be trusted, and the posterior replaces an all-must-pass filter.

Built from DataFrame functions only. One pass over the texts makes a few numbers a row, which
are settled in the shared folder; votes have at most 3**10 patterns, so the counts of patterns
fit one row whatever the size of the corpus, and the whole fit is one expression over it.

Defined results: a null or empty text has no words (all counts 0) and fails the base rule;
ids may be null or repeated, a row stands for itself; other columns are ignored; an empty
table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACE, settle, text_of, words_of

RULES = ("length", "word_size", "symbols", "symbol_chars", "symbol_ends", "dup_lines", "repeats", "capitals", "shouts", "variety")
SYMBOLS = r"[#*$%&|<>]"
ROUNDS = 25


def repeat_windows(docs: DataFrame, words: str, out: str, width: int = 5) -> DataFrame:
    """Add `out`: how many words stand in windows of `width` words that the row's array holds twice or more.

    Hashes of windows; where any is found twice they are sorted with their places, so the cost is n log n a text.
    """
    n = F.size(words)
    hashes = F.transform(
        F.slice(F.col(words), F.lit(1), F.greatest(n - (width - 1), F.lit(0))),
        lambda x, i: F.xxhash64(*[F.get(F.col(words), i + k) for k in range(width)]),
    )
    df = docs.withColumn("_h", hashes)
    df = df.withColumn(
        "_s",
        F.when(
            F.size(F.array_distinct("_h")) < F.size("_h"),
            F.array_sort(F.transform("_h", lambda x, i: F.struct(x.alias("h"), i.alias("i")))),
        ),
    ).drop("_h")
    same = lambda e, at: F.coalesce(F.get(F.col("_s"), at)["h"] == e["h"], F.lit(False))
    df = df.withColumn("_p", F.sort_array(F.transform(F.filter("_s", lambda e, i: same(e, i - 1) | same(e, i + 1)), lambda e: e["i"]))).drop("_s")
    start = F.struct(F.lit(0).alias("end"), F.lit(0).cast("bigint").alias("n"))
    step = lambda a, x: F.struct((x + width).alias("end"), (a["n"] + F.least(F.lit(width), x + width - a["end"])).alias("n"))
    covered = F.aggregate(F.coalesce(F.col("_p"), F.array().cast("array<int>")), start, step, lambda a: a["n"])
    return df.withColumn(out, covered).drop("_p")


def measures(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **keep: Column) -> DataFrame:
    """A row per document: the counts that rules read, and the columns in `keep` by their new names."""
    df = docs.select(docs[id_col].alias("doc_id"), text_of(docs, text_col).alias("_t"), *[c.alias(k) for k, c in keep.items()])
    has_word = lambda line: line.rlike(r"[^\x20\x09-\x0D]")
    df = df.select(
        "doc_id",
        *keep,
        words_of(F.col("_t")).alias("_w"),
        F.filter(F.split("_t", "\n"), has_word).alias("_l"),
        F.char_length(F.regexp_replace("_t", SPACE, "")).cast("bigint").alias("word_chars"),
        F.regexp_count("_t", F.lit(SYMBOLS)).cast("bigint").alias("n_symbols"),
        F.regexp_count("_t", F.lit(r"[#*$%&|<>](?=[\x20\x09-\x0D]|$)")).cast("bigint").alias("n_symbol_ends"),
        F.regexp_count("_t", F.lit(r"[\p{Lu}]")).cast("bigint").alias("n_capitals"),
        F.regexp_count("_t", F.lit(r"!")).cast("bigint").alias("n_shouts"),
    )
    df = df.select(
        "*",
        F.size("_w").cast("bigint").alias("n_words"),
        F.size(F.array_distinct("_w")).cast("bigint").alias("n_distinct"),
        F.size("_l").cast("bigint").alias("n_lines"),
        (F.size("_l") - F.size(F.array_distinct("_l"))).cast("bigint").alias("n_dup_lines"),
    ).drop("_l")
    df = repeat_windows(df, "_w", "n_repeat_words").drop("_w")
    failed = (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))
    return df.withColumn("base_failed", failed)


def votes() -> list[Column]:
    """+1 for good, -1 for bad, 0 to abstain; in the order of RULES."""
    n, c = F.col("n_words"), F.col
    per_word = lambda x: c(x) / F.greatest(n, F.lit(1))
    size = c("word_chars") / F.greatest(n, F.lit(1))
    capitals = c("n_capitals") / F.greatest(c("word_chars"), F.lit(1))
    bad_good = lambda bad, good: F.when(bad, -1).when(good, 1).otherwise(0)
    return [
        bad_good(n < 10, n >= 40),
        bad_good((size < 2) | (size > 15), size.between(3, 10)),
        bad_good(per_word("n_symbols") > 0.1, per_word("n_symbols") < 0.03),
        bad_good(c("n_symbols") > 0.03 * c("word_chars"), c("n_symbols") < 0.01 * c("word_chars")),
        bad_good(per_word("n_symbol_ends") > 0.1, per_word("n_symbol_ends") < 0.03),
        bad_good((c("n_lines") > 2) & (c("n_dup_lines") > 0.3 * c("n_lines")), (c("n_lines") > 2) & (c("n_dup_lines") < 0.1 * c("n_lines"))),
        bad_good(per_word("n_repeat_words") > 0.2, per_word("n_repeat_words") < 0.05),
        bad_good(capitals > 0.3, capitals < 0.1),
        bad_good(per_word("n_shouts") > 0.2, per_word("n_shouts") < 0.05),
        bad_good((n >= 50) & (c("n_distinct") < 0.2 * n), c("n_distinct") > 0.4 * n),
    ]


def _fit(patterns: Column, rounds: int) -> Column:
    """Posterior of each pattern after `rounds` of expectation-maximisation, as one expression over array<struct<v,n>>.

    `v` holds 3 * rule + vote + 1 for each rule. What is estimated is how often each rule votes bad, abstains or
    votes good on good and on bad documents. The start says which class is which: bad documents are of several kinds, so
    each passes most rules too, but a bad vote is rare on a good document. The share of
    good documents stays in 0.5 .. 0.98.
    """
    kinds = 3 * len(RULES)

    def expect(share: Column, ratios: Column) -> Column:
        one = lambda p: 1 / (1 + F.exp(-F.aggregate(p["v"], F.log(share / (1 - share)), lambda s, k: s + F.get(ratios, k))))
        return F.transform(patterns, one)

    def total(posts: Column, f) -> Column:
        return F.aggregate(F.zip_with(patterns, posts, f), F.lit(0.0), lambda s, x: s + x)

    def maximise(posts: Column) -> Column:
        good, all_ = total(posts, lambda p, q: p["n"] * q), total(posts, lambda p, q: p["n"] * F.lit(1.0))
        of = lambda k, f: total(posts, lambda p, q: F.when(F.array_contains(p["v"], F.lit(k)), p["n"] * f(q)).otherwise(0.0))
        # a vote counts a little even where no document has it
        ratio = lambda k: F.log((of(k, lambda q: q) + 0.5) / (good + 1.5)) - F.log((of(k, lambda q: 1 - q) + 0.5) / (all_ - good + 1.5))
        share = F.greatest(F.lit(0.5), F.least(F.lit(0.98), good / F.greatest(all_, F.lit(1.0))))
        held = F.array(F.struct(share.alias("share"), F.array(*[ratio(k) for k in range(kinds)]).alias("ratios")))
        return F.transform(held, lambda s: F.struct(s["share"].alias("share"), s["ratios"].alias("ratios"), expect(s["share"], s["ratios"]).alias("posts")))[0]

    share, ratios = F.lit(0.85), F.array(*[F.log(F.lit(x)) for x in (0.01 / 0.15, 0.04 / 0.05, 0.95 / 0.8)] * len(RULES))
    start = F.struct(share.alias("share"), ratios.alias("ratios"), expect(share, ratios).alias("posts"))
    return F.aggregate(F.sequence(F.lit(1), F.lit(rounds)), start, lambda state, _: maximise(state["posts"]))


def pattern_of() -> Column:
    return F.array(*[v + (3 * j + 1) for j, v in enumerate(votes())])


def learn(measured: DataFrame, rounds: int = ROUNDS) -> DataFrame:
    """A row per pattern of votes (3**10 at most, and no more than there are documents): pattern, n, posterior, and the fit."""
    coded = measured.select(pattern_of().alias("v")).groupBy("v").agg(F.count(F.lit(1)).cast("double").alias("n"))
    one = coded.agg(F.array_sort(F.collect_list(F.struct("v", "n"))).alias("p")).select("p", _fit(F.col("p"), rounds).alias("fit"))
    return one.select("fit.share", "fit.ratios", F.explode(F.arrays_zip("p", F.col("fit.posts").alias("q"))).alias("x")).select(
        F.col("x.p.v").alias("pattern"), F.col("x.p.n").alias("n"), F.col("x.q").alias("posterior"), "share", "ratios"
    )


def quality_rules(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.5, rounds: int = ROUNDS) -> DataFrame:
    """A row per document: its counts, base_failed, the posterior and kept (never where the base rule failed)."""
    measured = settle(measures(docs, id_col, text_col))
    known = learn(measured, rounds).select("pattern", "posterior")  # 3**10 rows at most
    scored = measured.withColumn("pattern", pattern_of()).join(F.broadcast(known), "pattern", "left")
    return scored.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed",
        (~F.col("base_failed") & (F.coalesce("posterior", F.lit(0.0)) >= threshold)).alias("kept"), "posterior",
    )
