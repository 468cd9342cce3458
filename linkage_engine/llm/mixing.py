"""Temperature mixing of sources, realised as block permutations.

Tokens are those of a public tokenizer, counted as the rollups do; all that follows is native operators.

A source's weight is its token share to the power ``alpha``, normalised.  ``alpha`` is found by
bisection: the largest exponent whose mixture reaches a target entropy, or the smallest that keeps
the repetition of every source within a limit.  The budget is the smallest that draws
every source at least once, so no document is left out.  Each source is drawn in
whole permutations (epochs) and a last part of one; the drawn tokens of a source are dealt
over blocks in equal parts, so every block has the mixture's weights; within a block,
documents are in hashed order.

Running token counts come from two levels: hashed cells of a source are summed, the sums of
cells are accumulated, and only a cell is ever sorted in one task.  Cells grow in number with the rows:
one for every ``CELL_ROWS`` rows, ``CELLS`` at least.

Defined cases: null sources are a source of their own; a document without tokens counts one,
so that it has a place; repeated rows are drawn each; a null doc_id hashes to a fixed
value; an empty table gives no rows; other columns are ignored or passed through by name.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from linkage_engine.llm.rollups import token_counts
from linkage_engine.storage import stash

CELLS, CELL_ROWS = 256, 16_384


def sizes(docs: DataFrame, tokenizer: str | None = None) -> DataFrame:
    """(doc_id, source, tokens) of every row, one token at least."""
    counted = token_counts(docs, tokenizer)
    return counted.select("doc_id", "source", F.greatest("n_tokens", F.lit(1)).cast("long").alias("tokens"))


def source_totals(rows: DataFrame) -> DataFrame:
    """(source, tokens, documents); partial sums before the shuffle."""
    return rows.groupBy("source").agg(F.sum("tokens").alias("tokens"), F.count(F.lit(1)).alias("documents"))


def _weights(tokens: Column, alpha: Column) -> Column:
    raw = F.transform(tokens, lambda t: F.pow(t / F.array_max(tokens), alpha))
    return F.transform(raw, lambda x: x / F.aggregate(raw, F.lit(0.0), lambda a, b: a + b))


def _entropy(weights: Column) -> Column:
    return F.aggregate(weights, F.lit(0.0), lambda a, w: a - F.when(w > 0, w * F.log(w)).otherwise(0.0))


def _repetition(tokens: Column, alpha: Column) -> Column:
    """Epochs of the most repeated source when the least repeated one is drawn once."""
    epochs = F.transform(tokens, lambda t: F.pow(t / F.array_max(tokens), alpha - 1))
    return F.array_max(epochs) / F.array_min(epochs)


def temperature(totals: DataFrame, entropy: float | None = None, repetition: float | None = None, steps: int = 50) -> DataFrame:
    """One row with the bisected exponent ``alpha`` in [0, 1] and the number of sources.

    ``entropy`` is a share of the largest possible entropy; ``repetition`` a number of epochs.
    With both, the target entropy is met as far as the limit allows.  The source table is
    held as one array: sources are few against documents.
    """
    one = totals.agg(F.sort_array(F.collect_list(F.col("tokens").cast("double"))).alias("t")).where(F.size("t") > 0)
    t = F.col("t")
    span = F.struct(F.lit(0.0).alias("lo"), F.lit(1.0).alias("hi"))

    def halve(ok):
        """Bisection between lo (holds) and hi (fails), or the other way round."""

        def step(s, _):
            mid = (s["lo"] + s["hi"]) / 2
            good = ok(mid)
            return F.struct(F.when(good, mid).otherwise(s["lo"]).alias("lo"), F.when(good, s["hi"]).otherwise(mid).alias("hi"))

        return F.aggregate(F.sequence(F.lit(1), F.lit(steps)), span, step)

    alpha = F.lit(1.0)
    if entropy is not None:
        goal = F.lit(entropy) * F.log(F.size("t").cast("double"))
        alpha = F.when(_entropy(_weights(t, F.lit(1.0))) >= goal, F.lit(1.0)).otherwise(halve(lambda a: _entropy(_weights(t, a)) >= goal)["lo"])
    if repetition is not None:
        within = lambda a: _repetition(t, a) <= F.lit(float(repetition))
        least = F.when(within(F.lit(0.0)), F.lit(0.0)).otherwise(halve(lambda a: ~within(a))["hi"])
        alpha = F.greatest(alpha, least) if entropy is not None else least
    return one.select(alpha.alias("alpha"), F.size("t").alias("sources"))


def plan(totals: DataFrame, exponent: DataFrame, block_tokens: int) -> DataFrame:
    """(source, tokens, documents, weight, epochs, blocks) of every source.

    One row of sums over the sources; the budget gives the least repeated source one epoch.
    """
    raw = totals.crossJoin(F.broadcast(exponent.select("alpha"))).withColumn("raw", F.pow(F.col("tokens").cast("double"), F.col("alpha")))
    sums = raw.agg(F.sum("raw").alias("all"), F.max(F.col("tokens") / F.col("raw")).alias("scale"))
    out = raw.crossJoin(F.broadcast(sums)).withColumn("weight", F.col("raw") / F.col("all"))
    budget = F.col("scale") * F.col("all")
    epochs = F.greatest(F.round(budget * F.col("weight") / F.col("tokens"), 9), F.lit(1.0))
    return out.select("source", "tokens", "documents", "alpha", "weight", epochs.alias("epochs"), F.greatest(F.ceil(budget / block_tokens), F.lit(1)).cast("long").alias("blocks"))


def draw(rows: DataFrame, mixture: DataFrame, key: str, seed: int = 17, cells: int = CELLS) -> DataFrame:
    """Rows (key, source, tokens) as often as their source's epochs say, with epoch, block and rank in it.

    A document of the last, partial epoch is drawn if it begins before the budget of its source ends.
    """
    # A source's rows are many; its plan is one row, joined by the cell so that a large source is spread.
    spread = mixture.select(F.col("source").alias("_s"), "epochs", "blocks", F.col("tokens").alias("_total"))
    cell = F.pmod(F.xxhash64(F.col(key), F.lit(seed)), F.lit(cells)).cast("int")
    base = rows.withColumn("cell", cell)
    sums = base.groupBy("source", "cell").agg(F.sum("tokens").alias("held"))
    w = Window.partitionBy("source").orderBy("cell").rowsBetween(Window.unboundedPreceding, -1)
    begins = sums.select(F.col("source").alias("_s"), F.col("cell").alias("_c"), F.coalesce(F.sum("held").over(w), F.lit(0)).alias("begin"))
    begins = begins.join(spread, begins["_s"].eqNullSafe(spread["_s"])).select(begins["_s"], "_c", "begin", "epochs", "blocks", "_total")
    begins = stash(begins, "cells")
    inner = Window.partitionBy("source", "cell").orderBy(F.xxhash64(F.col(key), F.lit(seed + 1)), key).rowsBetween(Window.unboundedPreceding, -1)
    placed = base.withColumn("_in", F.coalesce(F.sum("tokens").over(inner), F.lit(0)))
    at = placed.join(begins, F.col("source").eqNullSafe(F.col("_s")) & (F.col("cell") == F.col("_c"))).withColumn("place", F.col("begin") + F.col("_in"))
    times = F.ceil(F.col("epochs") - F.col("place") / F.col("_total")).cast("int")
    drawn = at.withColumn("epoch", F.explode(F.sequence(F.lit(1), F.greatest(times, F.lit(1)))))
    share = ((F.col("epoch") - 1) + F.col("place") / F.col("_total")) / F.col("epochs")
    block = F.least(F.floor(share * F.col("blocks")), F.col("blocks") - 1).cast("long")
    return drawn.withColumn("block", block).withColumn("order_key", F.xxhash64(F.col(key), F.col("epoch"), F.lit(seed + 2))).drop("_s", "_c", "_in", "_total", "begin", "place", "cell", "epochs", "blocks")


def mix(docs: DataFrame, entropy: float | None = 0.98, repetition: float = 4.0, block_tokens: int = 1 << 20, seed: int = 17, tokenizer: str | None = None) -> tuple[DataFrame, DataFrame]:
    """The drawn rows (doc_id, source, tokens, epoch, block, order_key) and the mixture."""
    rows = stash(sizes(docs, tokenizer), "sizes")
    totals = stash(source_totals(rows), "sources")
    held = totals.agg(F.sum("documents")).first()[0] or 0
    mixture = stash(plan(totals, temperature(totals, entropy, repetition), block_tokens), "mixture")
    return draw(rows, mixture, "doc_id", seed, max(CELLS, held // CELL_ROWS)), mixture


def mix_documents(docs: DataFrame, entropy: float | None = None, repetition: float = 2.0, seed: int = 17) -> DataFrame:
    """``docs`` with each row as often as its source's epochs say; columns as given."""
    from linkage_engine.llm.words import fresh

    key, many, turn = (fresh(docs.columns, c) for c in ("_id", "_times", "_turn"))
    drawn, _ = mix(docs, entropy, repetition, seed=seed)
    times = drawn.groupBy(F.col("doc_id").alias(key)).agg(F.max("epoch").alias(many))
    with_times = docs.join(times.hint("merge"), F.col("doc_id").cast("long").eqNullSafe(F.col(key)))
    return with_times.withColumn(turn, F.explode(F.sequence(F.lit(1), F.col(many)))).drop(key, many, turn)
