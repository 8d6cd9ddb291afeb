"""Quality rules: hashed n-gram log-likelihood ratio of trusted to raw text, by DataFrame functions only.

Words and word pairs are hashed to a fixed number of buckets. Two smoothed
multinomials over the buckets are counted, one over trusted documents and one over
the whole corpus; a document's score is the mean log ratio of its n-grams. The
ratios are rounded to integers, so that sums and verdicts do not depend on the
order of addition, and travel as one array of fixed length.

Balanced, a document is scored by ratios counted over the half of the corpus that it
is not in, and raw text is weighted to the trusted text's shares of given columns
(language, source): neither a label nor a rare topic moves the score by itself.

Texts are read once: what the rules count, and the buckets of a document's n-grams, are
written to the shared folder, and counts and scores are taken from there.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from walkprox.llm.common import stored, words

#: Log ratios are held as integers of this unit.
UNIT = 1 << 20
SYMBOLS = r"[#*$%&|<>]"
HAS_WORD = r"[^\x20\x09-\x0D]"
#: Balanced weights of raw text are integers of one part in this number, between an eighth and eight.
WEIGHT_UNIT, MOST_WEIGHT = 1024, 8
#: Tables of groups of at most so many rows are broadcast.
MOST_BROADCAST_GROUPS = 50_000


def ngram_buckets(hashes: Column, buckets: int) -> Column:
    """Buckets of all words and of all pairs of neighbours, from the words' 64-bit hashes."""
    n = F.size(hashes)
    pairs = F.zip_with(F.slice(hashes, F.lit(1), F.greatest(n - 1, F.lit(0))), F.slice(hashes, F.lit(2), F.greatest(n - 1, F.lit(0))), lambda a, b: F.pmod(F.xxhash64(a, b), F.lit(buckets)).cast("int"))
    return F.concat(F.transform(hashes, lambda a: F.pmod(a, F.lit(buckets)).cast("int")), F.when(n > 1, pairs).otherwise(F.array().cast("array<int>")))


def trusted_ids(labels: DataFrame, *, id_col: str = "doc_id", label_col: str = "quality", most: int = 50_000) -> DataFrame:
    """Keys of the trusted documents: those labelled 1, at most ``most`` of them, drawn by a hash of the key."""
    good = labels.where(F.col(label_col) == 1).where(F.col(id_col).isNotNull()).select(F.col(id_col).alias("trusted_id")).distinct()
    return good.orderBy(F.xxhash64("trusted_id", F.lit("trusted")), "trusted_id").limit(most)


def _every_bucket(counts: DataFrame, halves: int, buckets: int) -> DataFrame:
    """Sums of raw and trusted counts with a row for each half and bucket, then one row a half: ``b``, sorted by bucket, and totals."""
    none = F.lit(0).cast("long")
    every = counts.sparkSession.range(halves * buckets).select(F.floor(F.col("id") / buckets).cast("int").alias("half"), F.pmod("id", F.lit(buckets)).cast("int").alias("bucket"), none.alias("raw"), none.alias("good"))
    full = counts.unionByName(every).groupBy("half", "bucket").agg(F.sum("raw").alias("raw"), F.sum("good").alias("good"))
    return full.groupBy("half").agg(F.sort_array(F.collect_list(F.struct("bucket", "good", "raw"))).alias("b"), F.sum("good").alias("goods"), F.sum("raw").alias("raws"))


def bucket_weights(facts: DataFrame, *, buckets: int, smoothing: float) -> DataFrame:
    """``half, weights``, of half 0 alone: the integer log ratio of each bucket, counted over the whole corpus. ``facts(t, grams)``."""
    counts = facts.select(F.lit(0).alias("half"), F.explode("grams").alias("bucket"), "t").groupBy("half", "bucket").agg(F.count("*").alias("raw"), F.sum("t").alias("good"))
    add = F.lit(float(smoothing))
    ratio = lambda x: F.log((x["good"] + add) / (F.col("goods") + add * buckets)) - F.log((x["raw"] + add) / (F.col("raws") + add * buckets))
    return _every_bucket(counts, 1, buckets).select("half", F.transform("b", lambda x: F.round(ratio(x) * UNIT).cast("long")).alias("weights"))


def half_of(text_col: str) -> Column:
    """Which half of the corpus a text is in; equal texts are in the same one."""
    return F.pmod(F.xxhash64(F.coalesce(F.col(text_col), F.lit("")), F.lit("half")), F.lit(2)).cast("int")


def balanced_weights(facts: DataFrame, groups: list[str], *, buckets: int, smoothing: float) -> DataFrame:
    """``half, weights``: for each half, the integer log ratios that score its documents, counted over the other half. ``facts(t, half, n, grams, …)``.

    Raw text is weighted, column by column, to the shares that the trusted text has, and scaled to its total.
    """
    sums = stored(facts.groupBy("half", *groups).agg(F.sum("n").alias("raw"), F.sum(F.col("n") * F.col("t")).alias("good")), "quality-groups")
    whole = F.broadcast(sums.groupBy("half").agg(F.sum("raw").alias("raws"), F.sum("good").alias("goods")))
    weight, marked = F.lit(1.0), facts
    for g in groups:
        own = sums.groupBy("half", g).agg(F.sum("raw").alias("raw"), F.sum("good").alias("good")).join(whole, "half")
        share = F.coalesce(F.col("good") * F.col("raws") / F.nullif(F.col("raw") * F.col("goods").cast("double"), F.lit(0.0)), F.lit(1.0))
        own = stored(own.select("half", g, F.least(F.lit(float(MOST_WEIGHT)), F.greatest(F.lit(1 / MOST_WEIGHT), share)).alias(f"w_{g}")), "quality-shares")
        marked = marked.join(F.broadcast(own) if own.count() <= MOST_BROADCAST_GROUPS else own, ["half", g])
        weight = weight * F.col(f"w_{g}")
    grams = marked.select("half", "t", F.round(weight * WEIGHT_UNIT).cast("long").alias("w"), F.explode("grams").alias("bucket"))
    counts = grams.groupBy("half", "bucket").agg(F.sum("w").alias("raw"), F.sum("t").alias("good"))
    add, scale = F.lit(float(smoothing)), F.col("goods") / F.greatest(F.col("raws"), F.lit(1))
    ratio = lambda x: F.log(x["good"] + add) - F.log(x["raw"] * scale + add)
    return _every_bucket(counts, 2, buckets).select((1 - F.col("half")).alias("half"), F.transform("b", lambda x: F.round(ratio(x) * UNIT).cast("long")).alias("weights"))


def window_hashes(hashes: Column) -> Column:
    """Hashes of all three-word windows."""
    n = F.size(hashes)
    return F.when(n >= 3, F.transform(F.sequence(F.lit(0), n - 3), lambda i: F.xxhash64(F.get(hashes, i), F.get(hashes, i + 1), F.get(hashes, i + 2)))).otherwise(F.array().cast("array<bigint>"))


def document_facts(docs: DataFrame, *, text_col: str, buckets: int, carry: dict[str, str], groups: dict[str, str]) -> DataFrame:
    """The base rules' counts, the half and the buckets of all n-grams of each document; ``carry`` and ``groups`` name columns and what to call them."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    kept = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "half", *carry.values(), *groups.values()]
    lines = F.filter(F.split(text, "\n"), lambda x: x.rlike(HAS_WORD))
    first = docs.select(
        *[F.col(c).alias(k) for c, k in carry.items()],
        *[F.coalesce(F.col(c).cast("string"), F.lit("")).alias(k) for c, k in groups.items()],
        words(F.col(text_col)).alias("_words"),
        lines.alias("_lines"),
        (F.size(F.split(text, SYMBOLS)) - 1).cast("long").alias("n_symbols"),
        half_of(text_col).alias("half"),
    )
    second = first.select(
        *carry.values(), *groups.values(), "n_symbols", "half",
        F.size("_words").cast("long").alias("n_words"),
        F.aggregate("_words", F.lit(0).cast("long"), lambda a, w: a + F.length(w)).alias("word_chars"),
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"),
        F.transform("_words", lambda w: F.xxhash64(w)).alias("_h"),
    )
    third = second.select(*kept, window_hashes(F.col("_h")).alias("_tri"), ngram_buckets(F.col("_h"), buckets).alias("grams"))
    fourth = third.select(*kept, "grams", F.when(F.size(F.array_distinct("_tri")) < F.size("_tri"), F.sort_array(F.transform("_tri", lambda x, i: F.struct(x.alias("h"), i.alias("i"))))).otherwise(F.array().cast("array<struct<h:bigint,i:int>>")).alias("_sorted"))
    again = F.filter("_sorted", lambda x, i: (x["h"] == F.get(F.col("_sorted"), i - 1)["h"]) | (x["h"] == F.get(F.col("_sorted"), i + 1)["h"]))
    fifth = fourth.select(*kept, "grams", F.sort_array(F.transform(again, lambda x: x["i"])).alias("_again"))
    steps = F.transform("_again", lambda x, i: F.least(F.lit(3), F.coalesce(x - F.get(F.col("_again"), i - 1), F.lit(3))))
    return fifth.select(*kept, "grams", F.aggregate(steps, F.lit(0).cast("long"), lambda a, x: a + x).alias("n_repeat_words"))


def quality_rules(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", buckets: int = 1 << 14, smoothing: float = 5.0, threshold: float = -0.05, most_trusted: int = 50_000, balance: tuple[str, ...] | None = None, carry: tuple[str, ...] = ()) -> DataFrame:
    """One row per document: counts of the base rules, ``base_failed``, ``score`` and ``kept``.

    ``kept`` is false for a document that fails the base rules, else whether its mean
    log ratio is at least ``threshold``. The verdict is the same on every run. A null
    or empty text has no word and fails; without labelled rows all ratios measure the
    corpus against an even spread and only the base rules should be read. Repeated rows and null keys
    keep a row each; an empty table gives none; ``carry`` names columns to hand on.
    ``balance`` names the columns whose shares must not move the score (see ``balanced_weights``); without trusted text in the other half such a score is 0.
    """
    names = {c: f"c{i}" for i, c in enumerate(dict.fromkeys([id_col, *carry]))}
    groups = {c: f"g{i}" for i, c in enumerate(balance or ())}
    facts = stored(document_facts(docs, text_col=text_col, buckets=buckets, carry=names, groups=groups), "quality-facts")
    trusted = trusted_ids(labels, id_col=id_col, most=most_trusted)
    marked = facts.select(F.col(names[id_col]).alias("trusted_id"), "half", F.col("n_words").alias("n"), "grams", *groups.values())
    marked = marked.join(F.broadcast(trusted.withColumn("t", F.lit(1))), "trusted_id", "left").withColumn("t", F.coalesce("t", F.lit(0)))
    how = dict(buckets=buckets, smoothing=smoothing)
    weights = stored(bucket_weights(marked, **how) if balance is None else balanced_weights(marked, list(groups.values()), **how), "quality-weights")
    of_half = lambda half: weights.where(F.col("half") == half).select("weights").scalar()
    own = of_half(0) if balance is None else F.when(F.col("half") == 0, of_half(0)).otherwise(of_half(1))
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    rules = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
    scored = facts.select(*names.values(), *rules, "grams", own.alias("_weights"))
    total = F.aggregate("grams", F.lit(0).cast("long"), lambda a, g: a + F.get(F.col("_weights"), g))
    scored = scored.select(*names.values(), *rules, failed.alias("base_failed"), F.size("grams").alias("_n"), total.alias("_sum"))
    good = F.col("_sum") >= F.col("_n").cast("long") * F.lit(round(threshold * UNIT))
    score = F.col("_sum") / (F.greatest(F.col("_n"), F.lit(1)).cast("double") * UNIT)
    return scored.select(*[F.col(k).alias(c) for c, k in names.items()], *rules, "base_failed", score.alias("score"), (~F.col("base_failed") & good).alias("kept"))
