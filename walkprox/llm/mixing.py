"""Mixing sources to target weights by temperature, with DataFrame functions only.

Source token shares are raised to an exponent between 0 and 1 and normalised; the
exponent is bisected to the steepest flattening that keeps a repetition limit, or
to a target entropy. Each source then emits a budget of tokens: as many whole
permutations of its documents as fit, and the head of one more. Permutations are
orders of a hash of key and epoch, and running sums over them are made in two
levels (sums of hash ranges, themselves in runs, then sums inside one range), so a source with a third
of all rows is spread over many tasks. Budgets are dealt evenly over blocks.
Documents without a token weigh nothing and are emitted once.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from walkprox.llm.common import stored, words

#: Exponents are multiples of one part in this number, so that engines agree on them.
GRID = 1 << 20
#: Permutation keys have so many bits.
KEY_BITS = 60
#: A table of sources of at most so many rows is broadcast; a larger one is joined by shuffle.
MOST_BROADCAST_SOURCES = 50_000


@dataclass(frozen=True)
class MixTarget:
    """``repetition``: no source is repeated more often than this, beside the largest, which is seen once.
    ``entropy``: the weights' entropy over the largest possible one. One of the two."""

    repetition: float | None = None
    entropy: float | None = None


def word_count(text_col: str = "text") -> Column:
    return F.size(words(F.col(text_col))).cast("long")


def permutation_key(key: Column, epoch: Column, seed: int) -> Column:
    """Nonnegative 60-bit number from a digest of seed, epoch and key."""
    digest = F.md5(F.concat_ws(":", F.lit(str(seed)), epoch.cast("string"), F.coalesce(key.cast("string"), F.lit("null"))).cast("binary"))
    return F.conv(F.substring(digest, 1, KEY_BITS // 4), 16, 10).cast("long")


def source_totals(slim: DataFrame) -> DataFrame:
    return slim.groupBy("source").agg(F.sum("n_tokens").alias("tokens"), F.count("*").alias("docs"))


#: Exponents tried by one job of the search.
TRIES = 32


def solve_exponent(totals: DataFrame, target: MixTarget) -> float:
    """Smallest exponent of the grid that keeps the target, by bisection; one aggregate over the sources tells the sides of many exponents at once.

    Of the sources only those with tokens count; the driver gets a row of numbers per job.
    """
    totals = totals.where("tokens > 0")
    whole = totals.agg(F.max("tokens").alias("most"), F.min("tokens").alias("least"), F.sum("tokens").alias("all"), F.count("*").alias("n")).first()
    if not whole["n"] or whole["n"] == 1 or whole["most"] == whole["least"]:
        return 1.0
    share = F.col("tokens") / F.lit(float(whole["all"]))

    def reached(steps: list[int]) -> list[bool]:
        """Whether the mix at each of these exponents is no flatter than wanted."""
        powers = [F.lit(k / GRID) for k in steps]
        if target.repetition is not None:
            most = totals.agg(*[F.max(F.pow(F.col("tokens") / F.lit(float(whole["most"])), a - F.lit(1.0))) for a in powers]).first()
            return [x <= target.repetition for x in most]
        row = totals.agg(*[F.sum(F.pow(share, a)) for a in powers], *[F.sum(F.pow(share, a) * a * F.log(share)) for a in powers]).first()
        return [(math.log(z) - s / z) / math.log(whole["n"]) <= target.entropy for z, s in zip(row[: len(steps)], row[len(steps) :], strict=True)]

    low, high = -1, GRID
    while high - low > 1:
        steps = sorted({low + (high - low) * k // TRIES for k in range(1, TRIES)} - {low, high})
        for k, good in zip(steps, reached(steps), strict=True):
            if good:
                high = k
                break
            low = k
    return high / GRID


def source_budgets(totals: DataFrame, exponent: float, *, rows_per_range: int = 4_096) -> DataFrame:
    """Per source: tokens, weight, token budget, whole epochs, and log2 of the number of hash ranges.

    The overall budget is the one at which the source with the smallest ratio of weight to share, the largest one, is
    seen exactly once: every document is kept at least once.
    """
    some = totals.where("tokens > 0")
    most = some.agg(F.max("tokens").alias("most"))
    norm = some.select((F.pow(F.col("tokens") / F.lit(1.0), F.lit(exponent))).alias("p")).agg(F.sum("p").alias("z"))
    none = F.col("tokens") == 0
    budget = F.floor(F.pow(F.col("tokens") / F.col("most"), F.lit(exponent - 1.0)) * F.col("tokens") + F.lit(1e-6)).cast("long")
    return totals.select("source", "tokens", "docs", most.scalar().alias("most"), norm.scalar().alias("z")).select(
        "source",
        "tokens",
        F.when(none, F.lit(0.0)).otherwise(F.pow(F.col("tokens") / F.lit(1.0), F.lit(exponent)) / F.col("z")).alias("weight"),
        F.when(none, F.lit(0)).otherwise(F.greatest(budget, F.col("tokens"))).cast("long").alias("budget"),
        F.greatest(F.lit(0), F.ceil(F.log2(F.col("docs") / F.lit(float(rows_per_range))))).cast("int").alias("range_bits"),
    )


def with_budgets(slim: DataFrame, budgets: DataFrame, n_sources: int) -> DataFrame:
    side = F.broadcast(budgets) if n_sources <= MOST_BROADCAST_SOURCES else budgets
    return slim.join(side, "source")


def plan_mix(docs: DataFrame, target: MixTarget, *, source_col: str, tokens: Column) -> tuple[DataFrame, int]:
    """The budgets of all sources, written once, and how many sources there are."""
    slim = docs.select(F.coalesce(F.col(source_col), F.lit("")).alias("source"), F.coalesce(tokens, F.lit(0)).cast("long").alias("n_tokens"))
    totals = stored(source_totals(slim), "mix-totals")
    budgets = stored(source_budgets(totals, solve_exponent(totals, target)), "mix-budgets")
    return budgets, budgets.count()


def last_epoch() -> Column:
    """Number of a source's last, perhaps partial epoch."""
    return F.when(F.col("tokens") > 0, F.floor((F.col("budget") - 1) / F.col("tokens"))).otherwise(F.lit(0)).cast("int")


def mix_sources(docs: DataFrame, target: MixTarget, *, id_col: str = "doc_id", source_col: str = "source", tokens: Column | None = None, block_tokens: int = 1 << 20, seed: int = 7) -> DataFrame:
    """One row per emission: key, ``source``, ``n_tokens``, ``epoch``, ``block``, ``order_key``, and the source's ``weight``.

    Reading blocks in order, and rows of a block by ``order_key``, gives the mixed stream; each block holds each source's share of its tokens to within one document.
    A null source counts as the empty name. Documents without a token are emitted with
    those of their hash, at least once; a source of such documents alone has weight 0 and is spread over the blocks, each document once.
    Rows of equal key share a place and stay together. An empty table gives no row.
    """
    tokens = word_count() if tokens is None else tokens
    slim = stored(docs.select(F.col(id_col).alias("key"), F.coalesce(F.col(source_col), F.lit("")).alias("source"), F.coalesce(tokens, F.lit(0)).cast("long").alias("n_tokens")), "mix-rows")
    budgets, n = plan_mix(slim, target, source_col="source", tokens=F.col("n_tokens"))
    # the driver needs one number: how many blocks the whole budget fills
    blocks = max(1, -(-(budgets.agg(F.sum("budget")).first()[0] or 0) // block_tokens))
    rows = with_budgets(slim, budgets, n).withColumn("epoch", F.explode(F.sequence(F.lit(0), last_epoch())))
    rows = rows.withColumn("u", permutation_key(F.col("key"), F.col("epoch"), seed)).withColumn("r", F.expr(f"shiftright(u, {KEY_BITS} - range_bits)"))
    inside = Window.partitionBy("source", "epoch", "r").orderBy("u").rangeBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("inner", F.coalesce(F.sum("n_tokens").over(inside), F.lit(0)))
    # sums before a range: those of its run, and of the runs before; each window has about the root of a source's ranges
    ranges = rows.groupBy("source", "epoch", "r", F.expr("shiftright(r, range_bits div 2)").alias("run")).agg(F.sum("n_tokens").alias("part"))
    before = lambda *keys: Window.partitionBy("source", "epoch", *keys).orderBy(*(["r"] if keys else ["run"])).rowsBetween(Window.unboundedPreceding, -1)
    runs = ranges.groupBy("source", "epoch", "run").agg(F.sum("part").alias("whole")).select("source", "epoch", "run", F.coalesce(F.sum("whole").over(before()), F.lit(0)).alias("runs"))
    ranges = ranges.withColumn("outer", F.coalesce(F.sum("part").over(before("run")), F.lit(0))).join(runs, ["source", "epoch", "run"]).select("source", "epoch", "r", (F.col("outer") + F.col("runs")).alias("outer"))
    placed = rows.join(ranges, ["source", "epoch", "r"]).withColumn("start", F.col("epoch") * F.col("tokens") + F.col("outer") + F.col("inner"))
    kept = placed.where((F.col("start") < F.col("budget")) | (F.col("epoch") == 0))
    part = F.when(F.col("budget") > 0, F.col("start") / F.col("budget")).otherwise(F.col("u") / F.lit(float(1 << KEY_BITS)))
    return kept.select(
        F.col("key").alias(id_col), F.col("source").alias(source_col), "n_tokens", F.col("epoch").cast("long").alias("epoch"),
        F.least(F.lit(blocks - 1), F.floor(part * F.lit(float(blocks)))).cast("long").alias("block"),
        F.col("u").alias("order_key"), "weight",
    )


def repeat_rows(docs: DataFrame, target: MixTarget, *, id_col: str = "doc_id", source_col: str = "source", tokens: Column | None = None, seed: int = 7) -> DataFrame:
    """The documents as often as ``mix_sources`` emits them, in the order of the mix.

    Only the last, partial epoch of a source needs an exact cut: its emitted rows are those
    up to one hash, which is found on slim rows and handed back as a number per source. A copy's place in the
    stream is where its hash falls in its epoch's part of the budget, so that any stretch of the rows holds all sources in
    their weights; it differs from the place of ``mix_sources`` by chance of the hashes only.
    """
    tokens = word_count() if tokens is None else tokens
    slim = docs.select(F.col(id_col).alias("key"), F.coalesce(F.col(source_col), F.lit("")).alias("source"), F.coalesce(tokens, F.lit(0)).cast("long").alias("n_tokens"))
    placed = mix_sources(slim, target, id_col="key", source_col="source", tokens=F.col("n_tokens"), seed=seed)
    facts = [F.max(F.struct("epoch", "order_key")).alias("_end"), F.sum(F.when(F.col("epoch") == 0, F.col("n_tokens"))).alias("_tokens"), F.sum("n_tokens").alias("_all")]
    ends = stored(placed.groupBy(F.col("source").alias("_source")).agg(*facts), "mix-ends")
    side = F.broadcast(ends) if ends.count() <= MOST_BROADCAST_SOURCES else ends
    names = {f"_in_{i}": c for i, c in enumerate(docs.columns)}
    inside = docs.select(*[F.col(c).alias(k) for k, c in names.items()], F.col(id_col).alias("_key"), F.coalesce(F.col(source_col), F.lit("")).alias("_source"))
    last = F.col("_end")["epoch"]
    copies = F.when((last > 0) & (permutation_key(F.col("_key"), last, seed) > F.col("_end")["order_key"]), last - 1).otherwise(last)
    rows = inside.join(side, "_source").withColumn("_epoch", F.explode(F.sequence(F.lit(0).cast("long"), copies)))
    rows = rows.withColumn("_u", permutation_key(F.col("_key"), F.col("_epoch"), seed))
    share = F.col("_u") / F.lit(float(1 << KEY_BITS))
    rows = rows.withColumn("_at", F.when(F.col("_all") > 0, (F.col("_epoch") + share) * F.col("_tokens") / F.col("_all")).otherwise(share))
    order = ["_at", "_u", "_key"]
    return rows.repartitionByRange(*order).sortWithinPartitions(*order).select(*[F.col(k).alias(c) for k, c in names.items()])
