"""Temperature mixing with DataFrame functions only.

Source shares p of the tokens become weights p^a / sum(p^a). The exponent a is found by bisection, several halvings a job: each
job is one aggregate over the sources for a grid of exponents, so nothing depends on how many sources there are. The
goal is a repetition limit (no source is read more than `max_epochs` times) or a target entropy in nats. The weights
are realised over a token budget: each source is read in whole epochs and a last part, each epoch a new permutation
of the source's blocks and of the rows in each block; the block at the budget's end is cut at a row.

The default budget is the smallest one at which every source is read at least once in full, so no row is lost.

A row has as many tokens as white-space separated words, at least 1, so null and empty texts stay. A null source is a
source of its own. Repeated rows are read like others. An empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .prefix import ROWS_PER_BLOCK, block_of, block_starts, inside, n_blocks
from .textmap import keep

MAX_EPOCHS = 2.0
SEED = 17
#: Intervals that a job cuts the exponent's range into (six bisections at once), and jobs.
GRID, ROUNDS = 64, 5
#: Epochs of one source that a plan may list.
MOST_EPOCHS = 1_000_000


def word_count(text: str = "text") -> Column:
    return F.greatest(F.regexp_count(F.coalesce(F.col(text).cast("string"), F.lit("")), F.lit("[^ \\t\\n\\x0B\\f\\r]+")), F.lit(1)).cast("long")


def find_exponent(shares: DataFrame, max_epochs: float | None = MAX_EPOCHS, entropy: float | None = None, budget: int | None = None) -> float:
    """The flattest exponent in [0, 1] within the repetition limit, or the steepest one that reaches the entropy; shares(__source, __tokens).

    With both goals the entropy is reached as far as the repetition limit allows.
    """
    if entropy is not None and max_epochs is not None:
        return max(find_exponent(shares, None, entropy, budget), find_exponent(shares, max_epochs, None, budget))
    total = shares.agg(F.sum("__tokens")).first()[0]
    if not total or (entropy is None and max_epochs is None):
        return 1.0
    lo, hi = 0.0, 1.0
    for _ in range(ROUNDS):
        grid = [lo + (hi - lo) * k / GRID for k in range(GRID + 1)]
        a, p = F.col("a"), F.col("__tokens") / F.lit(float(total))
        e = shares.select(p.alias("p"), F.explode(F.array(*[F.struct(F.lit(k).alias("k"), F.lit(x).alias("a")) for k, x in enumerate(grid)])).alias("g")).select("p", "g.k", "g.a")
        sums = e.groupBy("k").agg(F.first("a").alias("a"), F.sum(F.pow("p", a)).alias("z"), F.sum(F.pow("p", a) * a * F.log("p")).alias("h"), F.max(F.pow("p", a - 1)).alias("most"), F.min(F.pow("p", a - 1)).alias("least"))
        repeats = F.col("most") / F.col("least") if budget is None else F.col("most") / F.col("z") * F.lit(budget / total)
        ok = (F.log("z") - F.col("h") / F.col("z") >= entropy - 1e-12) if entropy is not None else (repeats <= max_epochs + 1e-12)
        good = {r.k: r.ok for r in sums.select("k", ok.alias("ok")).collect()}
        # more temperature (a smaller exponent) raises both the entropy and the repeats
        if entropy is not None:
            k = max([k for k in good if good[k]], default=None)
            if k is None:
                return lo
            lo, hi = grid[k], grid[min(k + 1, GRID)]
        else:
            k = min([k for k in good if good[k]], default=None)
            if k is None:
                return 1.0
            lo, hi = grid[max(k - 1, 0)], grid[k]
    return lo if entropy is not None else hi


def mix(docs: DataFrame, max_epochs: float | None = MAX_EPOCHS, entropy: float | None = None, budget: int | None = None, seed: int = SEED, carry: bool = False, id_col: str = "doc_id", source_col: str = "source", text_col: str = "text", rows_per_block: int = ROWS_PER_BLOCK) -> DataFrame:
    """doc_id, source, epoch, tokens, weight, source_pos, mix_key, one row per reading of a row; with `carry` the columns of docs only.

    source_pos is the first token's place in the source's stream, mix_key (source_pos / target tokens, in [0, 1)) merges the streams.
    """
    source = F.coalesce(F.col(source_col).cast("string"), F.lit("\u0000none"))
    base = docs.select(*([F.struct(*[F.col(c) for c in docs.columns]).alias("__row_data")] if carry else []), F.col(id_col).cast("long").alias("__id"), F.xxhash64(F.col(text_col)).alias("__text"), source.alias("__source"), word_count(text_col).alias("__size"))
    light = base.select("__id", "__text", "__source", "__size")
    blocks = n_blocks(docs.count(), rows_per_block)
    totals = keep(light.groupBy("__source", block_of(blocks, F.col("__id"), F.col("__text")).alias("__block")).agg(F.sum("__size").alias("__size"), F.count("*").alias("__n")))
    shares = keep(totals.groupBy("__source").agg(F.sum("__size").alias("__tokens")))
    a = find_exponent(shares, max_epochs, entropy, budget)
    one = shares.agg(F.sum("__tokens").cast("double").alias("t")).first().t or 1.0
    powered = shares.withColumn("__w", F.pow(F.col("__tokens") / F.lit(one), F.lit(a)))
    z = powered.agg(F.sum("__w").alias("z"), F.max(F.col("__tokens") / F.col("__w")).alias("b")).first()
    whole = float(budget) if budget is not None else (z.b or 0.0) * (z.z or 1.0)
    goals = powered.select("__source", "__tokens", (F.col("__w") / F.lit(z.z or 1.0)).alias("__weight"), F.greatest(F.round(F.col("__w") / F.lit(z.z or 1.0) * F.lit(whole)), F.lit(0)).cast("long").alias("__goal"))
    most = goals.agg(F.max(F.col("__goal") / F.col("__tokens"))).first()[0] or 0
    if most > MOST_EPOCHS:
        raise ValueError(f"a source would be read {most:.0f} times; give max_epochs or a smaller budget")
    epochs = F.sequence(F.lit(0), F.ceil(F.col("__goal") / F.col("__tokens")).cast("int") - 1)
    plan = totals.join(goals.where("__goal > 0"), "__source").withColumn("__epoch", F.explode(epochs))
    plan = block_starts(plan, ["__source", "__epoch"], [F.xxhash64(F.lit(seed), "__epoch", "__source", "__block"), F.col("__block")])
    plan = plan.withColumn("__at0", F.col("__at0") + F.col("__epoch") * F.col("__tokens")).where("__at0 < __goal").drop("__size", "__n", "__tokens")
    rows = base.withColumn("__block", block_of(blocks, F.col("__id"), F.col("__text"))).join(plan, ["__source", "__block"])
    rows = inside(rows, ["__source", "__block", "__epoch"], [F.xxhash64(F.lit(seed), "__epoch", "__id"), F.col("__id"), F.col("__size"), F.col("__text")]).where("__at < __goal")
    if carry:
        return rows.select(*[F.col("__row_data")[c].alias(c) for c in docs.columns])
    key = F.col("__at") / F.col("__goal")
    return rows.select(F.col("__id").alias("doc_id"), F.nullif(F.col("__source"), F.lit("\u0000none")).alias("source"), F.col("__epoch").alias("epoch"), F.col("__size").alias("tokens"), F.round("__weight", 9).alias("weight"), F.col("__at").alias("source_pos"), F.round(key, 9).alias("mix_key"))


def weights(docs: DataFrame, **options) -> DataFrame:
    """source, rows, tokens, share, weight of a mix, for reports."""
    mixed = mix(docs, **options)
    total = Window.partitionBy()
    return mixed.groupBy("source").agg(F.count("*").alias("rows"), F.sum("tokens").alias("tokens"), F.max("weight").alias("weight")).withColumn("share", F.col("tokens") / F.sum("tokens").over(total))
