"""Mixing sources to target weights under a token budget, by hierarchical budgeting.

A tree of domains, languages and sources has documents at its leaves. A leaf can give its tokens
``epochs`` times; a node what its children can. The budget goes down the tree: siblings share it by
weight, and where a child can't give its share, what is short goes to its siblings, by weight again,
before anything is left to the level above - which, knowing what each node can give, never hands a
node more than its descendants can take. Shares are whole tokens, rounded down.

A leaf fills its budget with whole epochs, then with a prefix of the next epoch: its documents in an
order drawn from (seed, epoch, id), for as long as their tokens fit. The place of the cut is found on
narrow rows, without texts: from sums over buckets of that order, then over buckets of the one bucket
that the cut falls in, and so on, and last among the documents of the last of them, of which a leaf
has a few. So a leaf with a third of all rows is no task by itself.

Only DataFrame operations are used. Odd rows: null levels count as a level named '' ; null and empty
texts have 0 tokens and cost nothing, so they come with the prefix where they fall; rows that share
an id are drawn one after the other, by the digest of their text; rows equal in both come together or
not at all; other columns pass through whatever their names.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .. import scratch
from .columns import unused

#: Leaves up to which the plan of the leaves is sent to every task; more are joined by shuffle.
BROADCAST_LEAVES = 20_000
#: Hexadecimal digits of the order that name a bucket of one step, and steps.
DIGITS, STEPS = 2, 3
WHOLE = "decimal(38,0)"


def words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(r"\S+")), F.lit(0)).cast("long")


def leaf_budgets(leaves: DataFrame, levels: Sequence[str], total: Column | int, weights: dict[str, DataFrame] | None = None, epochs: int = 1) -> DataFrame:
    """Budget of each leaf: the levels, tokens, budget.

    leaves: the levels and tokens (whole numbers). weights: by level, a table of that level and of
    those above it that matter, and weight (a whole number >= 0); what it lacks weighs 1.
    """
    below = {len(levels): leaves.select(*levels, "tokens", (F.col("tokens") * epochs).cast(WHOLE).alias("can"))}
    for n in range(len(levels) - 1, 0, -1):
        below[n] = below[n + 1].groupBy(*levels[:n]).agg(F.sum("can").cast(WHOLE).alias("can"))
    given = None
    for n, level in enumerate(levels, 1):
        nodes = below[n]
        if weights and level in weights:
            w = weights[level]
            on = [c for c in w.columns if c != "weight"]
            nodes = nodes.join(w, on, "left").withColumn("weight", F.coalesce("weight", F.lit(1)).cast(WHOLE))
        else:
            nodes = nodes.withColumn("weight", F.lit(1).cast(WHOLE))
        nodes = nodes.withColumn("up", (total if isinstance(total, Column) else F.lit(total)).cast(WHOLE)) if given is None else nodes.join(given.withColumnRenamed("budget", "up"), list(levels[: n - 1]))
        above = list(levels[: n - 1])
        order = [F.when(F.col("weight") > 0, F.col("can").cast("double") / F.col("weight").cast("double")).asc_nulls_last(), F.col(level)]
        earlier = Window.partitionBy(*above).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
        siblings = Window.partitionBy(*above)
        nodes = (
            nodes.withColumn("w_left", F.sum("weight").over(siblings) - F.coalesce(F.sum("weight").over(earlier), F.lit(0)))
            .withColumn("b_left", F.col("up") - F.coalesce(F.sum("can").over(earlier), F.lit(0)))
            .withColumn("full", (F.col("weight") > 0) & (F.col("can").cast("double") * F.col("w_left").cast("double") <= F.col("weight").cast("double") * F.col("b_left").cast("double")))
        )
        # The children that give all they can come first in this order; the others share what these leave.
        short = ~F.col("full") & (F.col("weight") > 0)
        nodes = nodes.withColumn("w_rest", F.max(F.when(short, F.col("w_left"))).over(siblings)).withColumn("b_rest", F.max(F.when(short, F.col("b_left"))).over(siblings))
        share = F.floor(F.col("b_rest").cast("double") * F.col("weight").cast("double") / F.col("w_rest").cast("double"))
        given = nodes.select(*levels[:n], *(["tokens"] if n == len(levels) else []), F.when(F.col("full"), F.col("can")).when(short, F.least(F.col("can"), F.greatest(share, F.lit(0)).cast(WHOLE))).otherwise(0).cast(WHOLE).alias("budget"))
    return given.withColumn("budget", F.col("budget").cast("long"))


def drawn(seed: int, epoch: Column, id_col: Column) -> Column:
    return F.md5(F.concat_ws(":", F.lit(str(seed)), epoch.cast("string"), F.coalesce(id_col.cast("string"), F.lit(""))))


def added(columns: Sequence[str], levels: Sequence[str]) -> list[str]:
    """Names of the columns that ``mixed`` adds to rows of such columns: mix_tokens, mix_copies and mix_<level> for each level,
    with underscores in front of those that are taken."""
    return unused(columns, "mix_tokens", "mix_copies", *[f"mix_{x}" for x in levels])


def _cut(narrow: DataFrame, names: list[str]) -> DataFrame:
    """Of rows of the levels, rest, draw, digest, tokens: for each leaf with a cut, its bucket (a beginning of draws) and the last place
    inside that fits (null if none does)."""
    part = Window.partitionBy(*names)
    upto = part.rowsBetween(Window.unboundedPreceding, -1)
    inside = narrow.withColumns({"found": F.lit(""), "used": F.lit(0).cast("long")})
    cut, paths = None, []
    for step in range(1, STEPS + 1):
        sums = inside.groupBy(*names, "rest", "found", "used", F.substring("draw", 1, DIGITS * step).alias("bucket")).agg(F.sum("tokens").alias("t"))
        sums = sums.withColumn("before", F.col("used") + F.coalesce(F.sum("t").over(upto.orderBy("bucket")), F.lit(0)))
        # The first bucket that does not fit as a whole holds the cut; a leaf whose buckets all fit has none.
        first = sums.filter(F.col("before") + F.col("t") > F.col("rest")).groupBy(*names).agg(F.min(F.struct("bucket", "before")).alias("s")).select(*names, F.col("s.bucket").alias("found"), F.col("s.before").alias("used"))
        cut, path = scratch.written(first, "mix-cut")
        paths.append(path)
        inside = narrow.join(F.broadcast(cut), names).filter(F.col("draw").startswith(F.col("found")))
    places = inside.groupBy(*names, "rest", "used", "draw", "digest").agg(F.sum("tokens").alias("t"))
    fits = places.withColumn("after", F.col("used") + F.sum("t").over(part.orderBy("draw", "digest").rowsBetween(Window.unboundedPreceding, 0))).filter(F.col("after") <= F.col("rest"))
    last = fits.groupBy(*names).agg(F.max(F.struct("draw", "digest")).alias("last"))
    done, path = scratch.written(cut.select(*names, "found").join(last, names, "left").select(*names, "found", F.col("last.draw").alias("last_draw"), F.col("last.digest").alias("last_digest")), "mix-places")
    scratch.dropped(narrow.sparkSession, *paths)
    return done


def mixed(docs: DataFrame, levels: dict[str, Column], total: int | float, weights: dict[str, DataFrame] | None = None, epochs: int = 1, seed: int = 1, tokens: Column | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """All columns of the documents that are drawn, and those that ``added`` names: mix_tokens, mix_copies (times drawn, 1 or more), mix_<level>.

    levels: the tree from the root down, name -> expression over ``docs``. total: tokens, or if it is
    a float the fraction of all tokens that there are.
    """
    spark = docs.sparkSession
    own_tokens, own_copies, *own_names = added(docs.columns, list(levels))
    names = [f"level_{k}" for k in range(len(levels))]
    level = [F.coalesce(c.cast("string"), F.lit("")) for c in levels.values()]
    count = words(F.col(text_col)) if tokens is None else F.coalesce(tokens.cast("long"), F.lit(0))
    digest = F.md5(F.coalesce(F.col(text_col).cast("string"), F.lit("")))
    narrow, narrow_path = scratch.written(docs.select(*[c.alias(n) for n, c in zip(names, level, strict=True)], F.col(id_col).alias("id"), count.alias("tokens"), digest.alias("digest")), "mix-rows")
    leaves, leaf_path = scratch.written(narrow.groupBy(*names).agg(F.sum("tokens").alias("tokens")), "mix-leaves")
    if isinstance(total, float):
        total = int((leaves.agg(F.sum("tokens")).first()[0] or 0) * total)
    named = dict(zip(levels, names, strict=True))
    by_level = {named[k]: v.withColumnsRenamed({c: named[c] for c in v.columns if c != "weight"}) for k, v in (weights or {}).items()}
    # Whole epochs, and what is left for the prefix of the next one.
    plan = leaf_budgets(leaves, names, total, by_level, epochs).select(*names, F.when(F.col("tokens") > 0, F.floor(F.col("budget") / F.col("tokens"))).otherwise(0).cast("int").alias("whole"), F.when(F.col("tokens") > 0, F.col("budget") % F.col("tokens")).otherwise(0).alias("rest"))
    plan, plan_path = scratch.written(plan, "mix-plan")
    few = plan.count() <= BROADCAST_LEAVES
    sent = lambda df: F.broadcast(df) if few else df
    ordered = narrow.join(sent(plan.filter("rest > 0")), names).withColumn("draw", drawn(seed, F.col("whole") + 1, F.col("id")))
    placed, _ = scratch.written(plan.join(_cut(ordered.select(*names, "rest", "draw", "digest", "tokens"), names), names, "left"), "mix-places")
    scratch.dropped(spark, narrow_path, leaf_path, plan_path)
    where = unused([*docs.columns, own_tokens, own_copies, *own_names], *names, "mix_where", "mix_draw")
    keys, at, draw = where[: len(names)], where[-2], where[-1]
    table_ = placed.select(*[F.col(n).alias(k) for n, k in zip(names, keys, strict=True)], F.struct("whole", "rest", "found", "last_draw", "last_digest").alias(at))
    out = docs.withColumns(dict(zip(keys, level, strict=True))).join(sent(table_), keys).withColumn(draw, drawn(seed, F.col(at)["whole"] + 1, F.col(id_col)))
    d, w = F.col(draw), F.col(at)
    ahead = F.when(w["found"].isNull(), True).when(~d.startswith(w["found"]), d < w["found"]).when(w["last_draw"].isNull(), False).when(d == w["last_draw"], digest <= w["last_digest"]).otherwise(d < w["last_draw"])
    out = out.withColumn(own_copies, w["whole"] + ((w["rest"] > 0) & ahead).cast("int")).filter(F.col(own_copies) > 0).withColumn(own_tokens, count)
    return out.select(*[F.col(f"`{c}`") for c in docs.columns], own_tokens, own_copies, *[F.col(k).alias(n) for k, n in zip(keys, own_names, strict=True)])
