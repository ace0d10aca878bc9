"""Mixing sources to target weights by hierarchical budgets, with DataFrame functions only.

Leaves of the tree domain > language > source hold documents. A token target is divided from the root down by weights; a
node whose subtree cannot supply its share (all its tokens, `max_epochs` times) passes the shortage to its siblings, and
only what all of them cannot take falls to siblings of the parent, as a parent's share is itself filled up to what its subtree can supply. A leaf with
a budget of e whole passes and r tokens gives each document e times and the prefix of r tokens of a seeded order of pass e.
Prefixes are found by two levels of 256 buckets of the order's hash, so that no leaf is ever sorted in one task.
"""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import discard, materialise

LEVELS = ("domain", "lang", "source")
BIG = "decimal(38,0)"


def word_count(text: Column) -> Column:
    """Words parted by [\\x09-\\x0D\\x20]."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x09-\x0D\x20]+")), F.lit(0)).cast("long")


def _weight(level: str, weights: Mapping[str, Mapping[str, int]]) -> Column:
    """Whole-number weights of a level's nodes by name; 1 where none is stated."""
    out = F.lit(1)
    for name, w in weights.get(level, {}).items():
        out = F.when(F.col(level) == name, F.lit(int(w))).otherwise(out)
    return out.cast("long")


def fill(nodes: DataFrame, parent: list[str], name: str) -> DataFrame:
    """nodes (parent columns, `name`, w, cap, budget of the parent) with share: the parent's budget by weights, none above its cap.

    Children are ordered by cap / w, in thousandths, and name; the first whose cap exceeds its part of what is left ends the short ones. Parts are whole numbers rounded
    down; what rounding leaves, less than one a child, goes to the first of the others in that order. Children of weight 0 get nothing.
    """
    rank = Window.partitionBy(*parent).orderBy(F.col("ratio"), F.col(name).asc_nulls_first())
    before = rank.rowsBetween(Window.unboundedPreceding, -1)
    after = rank.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    live = nodes.withColumn("cap", F.when(F.col("w") > 0, F.col("cap")).otherwise(0))
    live = live.withColumn("ratio", F.when(F.col("w") > 0, F.expr("(cap * 1000) div w")).otherwise(F.lit(0)).cast("long"))
    live = live.withColumns({"cap_before": F.coalesce(F.sum("cap").over(before), F.lit(0)), "w_after": F.sum("w").over(after)})
    left = F.greatest(F.col("budget") - F.col("cap_before"), F.lit(0))
    live = live.withColumn("short", (F.col("cap").cast(BIG) * F.col("w_after") <= left.cast(BIG) * F.col("w")) | (F.col("w") == 0))
    # Once one child is not short, none after it is.
    live = live.withColumn("short", F.min(F.col("short").cast("int")).over(rank.rowsBetween(Window.unboundedPreceding, Window.currentRow)) == 1)
    whole = Window.partitionBy(*parent)
    live = live.withColumns(
        {
            "rest": F.greatest(F.max("budget").over(whole) - F.coalesce(F.sum(F.when(F.col("short"), F.col("cap"))).over(whole), F.lit(0)), F.lit(0)),
            "w_rest": F.sum(F.when(~F.col("short"), F.col("w"))).over(whole),
        }
    )
    part = F.expr(f"cast((cast(rest as {BIG}) * w) div w_rest as bigint)")
    live = live.withColumn("share", F.when(F.col("short"), F.col("cap")).otherwise(part).cast("long"))
    live = live.withColumns({"spare": F.col("rest") - F.sum(F.when(~F.col("short"), F.col("share"))).over(whole), "k": F.sum((~F.col("short")).cast("int")).over(rank.rowsBetween(Window.unboundedPreceding, Window.currentRow))})
    more = (~F.col("short") & (F.col("k") <= F.col("spare"))).cast("long")
    return live.withColumn("share", F.least(F.col("share") + F.coalesce(more, F.lit(0)), F.col("cap"))).select(*nodes.columns, "share")


def budgets(leaves: DataFrame, target_tokens: int | None, target_share: float, weights: Mapping, max_epochs: int) -> DataFrame:
    """(domain, lang, source, tokens, share) of leaves (domain, lang, source, tokens)."""
    tree = leaves.withColumn("cap", F.col("tokens") * max_epochs)
    goal = F.lit(int(target_tokens)) if target_tokens is not None else F.floor(F.sum("tokens").over(Window.partitionBy(F.lit(0))) * F.lit(target_share))
    top = tree.groupBy("domain").agg(F.sum("cap").alias("cap"), F.sum("tokens").alias("tokens"))
    top = top.withColumns({"w": _weight("domain", weights), "root": F.lit(0), "budget": goal.cast("long")})
    got = fill(top, ["root"], "domain").select("domain", F.col("share").alias("budget"))
    mid = tree.groupBy("domain", "lang").agg(F.sum("cap").alias("cap")).join(got.withColumnRenamed("domain", "_d"), F.col("domain").eqNullSafe(F.col("_d"))).drop("_d")
    got = fill(mid.withColumn("w", _weight("lang", weights)), ["domain"], "lang").select(F.col("domain").alias("_d"), F.col("lang").alias("_l"), F.col("share").alias("budget"))
    low = tree.join(got, F.col("domain").eqNullSafe(F.col("_d")) & F.col("lang").eqNullSafe(F.col("_l"))).drop("_d", "_l")
    return fill(low.withColumn("w", _weight("source", weights)), ["domain", "lang"], "source").select(*LEVELS, "tokens", "share")


def mix(
    docs: DataFrame,
    domain: Column,
    weights: Mapping[str, Mapping[str, int]] | None = None,
    target_tokens: int | None = None,
    target_share: float = 1.0,
    max_epochs: int = 4,
    seed: int = 1,
    id_col: str = "doc_id",
    text_col: str = "text",
    lang_col: str = "lang",
    source_col: str = "source",
    leaf_limit: int = 100_000,
) -> DataFrame:
    """The columns of docs, and n_tokens, epochs, take_tokens (long), of the documents that are taken: each `epochs` times whole and once more its first `take_tokens` tokens.

    The target is `target_tokens`, or `target_share` of all tokens. Null language, source or domain is a node of its own. Documents without tokens, null texts included,
    are never taken. The order of a pass is the MD5 of seed, pass and id (null: of the text's MD5 instead), then the id and the text's MD5; identical rows share a place.
    Added columns replace those of their names.
    """
    names = [c for c in docs.columns if c not in ("n_tokens", "epochs", "take_tokens")]
    # The columns of docs travel in one, so that no name of theirs clashes. Rows without an id are spread by their texts.
    marks = F.when(F.col(id_col).isNull(), F.md5(F.coalesce(F.col(text_col), F.lit("")).cast("binary"))).alias("mark")
    placed = {"id": F.col(id_col), "domain": domain.cast("string"), "lang": F.col(lang_col).cast("string"), "source": F.col(source_col).cast("string"), "n_tokens": word_count(F.col(text_col))}
    docs = docs.select(F.struct(*[F.col(c) for c in names]).alias("doc"), *[e.alias(c) for c, e in placed.items()], marks).where("n_tokens > 0")
    slim = materialise(docs.drop("doc"), "mix-sizes")
    leaves = slim.groupBy(*LEVELS).agg(F.sum("n_tokens").alias("tokens"))
    plan = budgets(leaves, target_tokens, target_share, weights or {}, max_epochs)
    whole = F.expr("share div tokens").cast("long")
    plan = materialise(plan.withColumns({"epochs": whole, "rest": F.col("share") - whole * F.col("tokens")}).select(*LEVELS, "epochs", "rest"), "mix-budgets")
    small = plan.count() <= leaf_limit

    def with_plan(df: DataFrame, table: DataFrame) -> DataFrame:
        side = table.withColumnsRenamed({k: f"_p_{k}" for k in LEVELS})
        cond = F.lit(True)
        for k in LEVELS:
            cond &= df[k].eqNullSafe(F.col(f"_p_{k}"))
        return df.join(F.broadcast(side) if small else side, cond).drop(*[f"_p_{k}" for k in LEVELS])

    place = F.md5(F.concat_ws(":", F.lit(str(seed)), F.col("epochs").cast("string"), F.coalesce(F.col("id").cast("string"), F.concat(F.lit("null:"), F.col("mark")))).cast("binary"))
    sums = with_plan(slim, plan.where("rest > 0")).withColumn("h", place)
    sums = materialise(sums.groupBy(*LEVELS, "rest", F.substring("h", 1, 2).alias("b1"), F.substring("h", 3, 2).alias("b2")).agg(F.sum("n_tokens").alias("t")), "mix-buckets")
    one = _cut(sums.groupBy(*LEVELS, "rest", "b1").agg(F.sum("t").alias("t")), [*LEVELS], "b1")
    inner = sums.drop("rest").join(one.withColumnsRenamed({k: f"_p_{k}" for k in LEVELS}).withColumnRenamed("b1", "_b1"), F.expr(" and ".join([*(f"{k} <=> _p_{k}" for k in LEVELS), "b1 = _b1"])))
    inner = inner.select(*LEVELS, F.col("left").alias("rest"), F.concat("b1", "b2").alias("b"), "t")
    two = _cut(inner, [*LEVELS], "b").withColumnsRenamed({"b": "cut", "left": "room"})
    side = two.withColumnsRenamed({k: f"_c_{k}" for k in LEVELS})
    full = plan.join(side, F.expr(" and ".join(f"{k} <=> _c_{k}" for k in LEVELS)), "left").select(*LEVELS, "epochs", "cut", "room")
    full = materialise(full, "mix-cuts")
    marked = with_plan(docs, full).withColumn("h", place)
    at = F.substring("h", 1, 4)
    names_out = [*[F.col(f"doc.`{c}`").alias(c) for c in names], "n_tokens", "epochs", "take_tokens"]
    sure = marked.where(F.col("cut").isNull() | (at != F.col("cut"))).withColumn("take_tokens", F.when(at < F.col("cut"), F.col("n_tokens")).otherwise(0).cast("long")).select(*names_out)
    # Only the documents of a leaf's one cut bucket, a 65,536th of it, are sorted.
    order = Window.partitionBy(*LEVELS).orderBy("h", "id", "m").rowsBetween(Window.unboundedPreceding, -1)
    edge = marked.where(at == F.col("cut")).withColumn("m", F.md5(F.col(f"doc.`{text_col}`").cast("binary")))
    before = F.coalesce(F.sum("n_tokens").over(order), F.lit(0))
    edge = edge.withColumn("take_tokens", F.greatest(F.least(F.col("room") - before, F.col("n_tokens")), F.lit(0)).cast("long")).select(*names_out)
    discard(slim)
    discard(sums)
    discard(plan)
    return sure.unionByName(edge).where("epochs > 0 or take_tokens > 0")


def _cut(sums: DataFrame, by: list[str], bucket: str) -> DataFrame:
    """The bucket of each leaf in which its running sum passes `rest`, and what is left for it."""
    before = F.coalesce(F.sum("t").over(Window.partitionBy(*by).orderBy(bucket).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return sums.withColumn("left", F.col("rest") - before).where("left > 0 and left <= t").select(*by, bucket, "left")
