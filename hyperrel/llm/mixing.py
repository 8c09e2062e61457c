"""Mixing of sources along a time-varying curriculum.

Training time runs from 0 to 1. Each source has a weight at each knot; weights are linear between knots and sum to 1 at
every knot, hence everywhere. Source s has demanded D_s(t) = B * integral of its weight up to t tokens by time t, with B
the token budget. Its documents stand in a fixed pseudo-random order; the document whose middle token is the x-th of the
source is trained at the t with D_s(t) = x, found by inverting the integral segment by segment in closed form.

supply='repeat': a source that runs out starts again (epoch 1, 2, ...); one with more tokens than its demand leaves the
rest out. supply='match': the demand of each source is scaled to just what it has, so every document is placed once and
the weights shape only when.

Running sums over a source would put a hot source in one task. They are taken inside (source, bucket) with many
pseudo-random buckets, and the sums of the buckets before are added from a small table.

Defined results: null source is the source ''; null or empty text has 0 tokens, and is placed with its neighbour; a
source without any token is placed at 0 once; repeated rows each get a place; an empty table gives an empty result;
other columns pass through `mix`, whatever their names."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from hyperrel.llm.common import cut, fresh, n_words

KNOTS = (0.0, 0.5, 1.0)
POWERS = (1.0, 0.85, 0.7)


def order_key(doc_id: Column, text: Column, seed: str) -> Column:
    """Pseudo-random order, the same in any engine with md5."""
    return F.md5(F.concat(F.lit(seed + "|"), F.coalesce(doc_id.cast("string"), F.lit("")), F.lit("|"), F.md5(F.coalesce(text, F.lit("")))))


def running(df: DataFrame, group: str, order: str, value: Column, out: str, prefix: int = 3) -> DataFrame:
    """Adds `out` = sum of value over the rows before in the group, in order of the hexadecimal column `order`, with
    16^prefix buckets a group instead of one window over it."""
    bucket, part, base = fresh(df.columns, "bucket", "part_sum", "base_sum")
    b = df.withColumns({bucket: F.substring(order, 1, prefix), part: value})
    sums = b.groupBy(group, bucket).agg(F.sum(part).alias(base))
    before = Window.partitionBy(group).orderBy(bucket).rowsBetween(Window.unboundedPreceding, -1)  # 16^prefix rows a group
    sums = sums.withColumn(base, F.coalesce(F.sum(base).over(before), F.lit(0)))
    within = Window.partitionBy(group, bucket).orderBy(order).rowsBetween(Window.unboundedPreceding, -1)
    return b.withColumn(out, F.coalesce(F.sum(part).over(within), F.lit(0))).join(sums, [group, bucket]).withColumn(out, F.col(out) + F.col(base)).drop(bucket, part, base)


def schedule(totals: DataFrame, budget: int | None = None, supply: str = "repeat", knots: tuple = KNOTS, powers: tuple = POWERS, weights: dict[str, tuple] | None = None) -> DataFrame:
    """(source_key, total, demand, segs) from (source_key, total); segs = array of (t0, dt, w0, slope, d0, d1, scale).

    A source named in `weights` has those weights at the knots; the others share what is left in proportion to
    total^power of each knot."""
    if supply not in ("repeat", "match") or len(knots) != len(powers) or list(knots) != sorted(set(knots)) or knots[0] != 0 or knots[-1] != 1:
        raise ValueError("supply is repeat or match; knots rise from 0 to 1, with one power each")
    weights = weights or {}
    if any(len(w) != len(knots) or min(w) < 0 for w in weights.values()):
        raise ValueError("each source needs a weight of at least 0 for each knot")
    fixed = [sum(w[k] for w in weights.values()) for k in range(len(knots))]
    if max(fixed) > 1 + 1e-9:
        raise ValueError("the given weights exceed 1 together")
    df = totals
    known = F.col("source_key").isin(*weights) if weights else F.lit(False)
    # The corpus-wide sums are one row, joined back; a global window would pull all sources to one task.
    free = [F.when(known | (F.col("total") <= 0), F.lit(0.0)).otherwise(F.pow(F.col("total").cast("double"), F.lit(float(p)))) for p in powers]
    sums = df.agg(F.sum("total").alias("corpus"), *[F.sum(x).alias(f"f{k}") for k, x in enumerate(free)])
    df = df.crossJoin(F.broadcast(sums))
    at = []
    for k, x in enumerate(free):
        w = F.when(F.col(f"f{k}") > 0, x / F.col(f"f{k}") * (1 - fixed[k])).otherwise(F.lit(0.0))
        for name, given in weights.items():
            w = F.when(F.col("source_key") == name, F.lit(float(given[k]))).otherwise(w)
        at.append(f"w{k}")
        df = df.withColumn(f"w{k}", w)
    b = F.lit(float(budget)) if budget is not None else F.col("corpus").cast("double")
    area, d = F.lit(0.0), []
    for k in range(len(knots) - 1):
        d.append(area)
        area = area + (F.col(at[k]) + F.col(at[k + 1])) * float((knots[k + 1] - knots[k]) / 2)
    scale = F.when(area > 0, F.col("total") / area).otherwise(F.lit(0.0)) if supply == "match" else b
    df = df.withColumns({"scale": scale, "area": area})
    segs = F.array(*[F.struct(F.lit(float(knots[k])).alias("t0"), F.lit(float(knots[k + 1] - knots[k])).alias("dt"), F.col(at[k]).alias("w0"), ((F.col(at[k + 1]) - F.col(at[k])) / float(knots[k + 1] - knots[k])).alias("slope"), (d[k] * F.col("scale")).alias("d0")) for k in range(len(knots) - 1)])
    return df.select("source_key", "total", (F.col("area") * F.col("scale")).alias("demand"), "scale", segs.alias("segs"))


def place(x: Column, scale: Column, segs: Column) -> Column:
    """The t at which demand reaches x."""
    seg = F.element_at(F.filter(segs, lambda s: s["d0"] <= x), -1)
    y = (x - seg["d0"]) / scale
    u = F.lit(2.0) * y / (seg["w0"] + F.sqrt(F.greatest(seg["w0"] * seg["w0"] + F.lit(2.0) * seg["slope"] * y, F.lit(0.0))))
    return F.when((scale <= 0) | (y <= 0), F.coalesce(seg["t0"], F.lit(0.0))).otherwise(seg["t0"] + F.least(F.greatest(u, F.lit(0.0)), seg["dt"]))


def positions(docs: DataFrame, seed: str = "mix", carry: tuple[str, ...] = (), **options) -> DataFrame:
    """(doc_id, source, tokens, epoch, position, order_key) sorted by position. Tokens are white-space words.

    options are those of `schedule`. carry: further columns of docs to keep."""
    supply = options.get("supply", "repeat")
    slim = docs.select("doc_id", "source", *carry, F.coalesce("source", F.lit("")).alias("source_key"), n_words(F.col("text")).alias("tokens"), order_key(F.col("doc_id"), F.col("text"), seed).alias("order_key"))
    slim = cut(slim)  # words are counted once; these rows are narrow
    plan = schedule(slim.groupBy("source_key").agg(F.sum("tokens").alias("total")), **options)
    run = running(slim, "source_key", "order_key", F.col("tokens"), "before").join(plan, "source_key")
    middle = F.col("before") + F.col("tokens") / 2.0
    passes = F.when(F.col("total") <= 0, F.lit(1)).when(middle > F.col("demand"), F.lit(0)).otherwise(F.floor((F.col("demand") - middle) / F.col("total")) + 1)
    if supply == "match":
        passes = F.lit(1)
    run = run.withColumns({"middle": middle, "passes": passes.cast("int")}).where("passes > 0")
    run = run.withColumn("epoch", F.explode(F.sequence(F.lit(0), F.col("passes") - 1)))
    at = F.round(F.when(F.col("total") <= 0, F.lit(0.0)).otherwise(place(F.col("middle") + F.col("epoch") * F.col("total"), F.col("scale"), F.col("segs"))), 9)
    return run.select("doc_id", "source", *carry, "tokens", F.col("epoch").cast("long").alias("epoch"), at.alias("position"), "order_key").orderBy("position", "order_key", "epoch")


def mix(docs: DataFrame, seed: str = "mix", **options) -> DataFrame:
    """The documents in training order, with the input's columns; a document repeats once for each epoch it is in.

    Rows that repeat doc_id, source and text are placed one by one."""
    place_, key, src, copies = fresh(docs.columns, "place", "key", "src", "copies")
    at = positions(docs, seed, **options)
    # identical rows: the list of their places goes to the row once, and comes apart again
    at = at.groupBy(F.col("order_key").alias(key), F.coalesce("source", F.lit("")).alias(src)).agg(F.collect_list("position").alias(place_))
    rows = docs.withColumns({key: order_key(F.col("doc_id"), F.col("text"), seed), src: F.coalesce("source", F.lit(""))})
    nth = Window.partitionBy(key, src).orderBy(F.lit(1))
    rows = rows.withColumn(copies, F.row_number().over(nth)).join(at, [key, src])
    mine = F.filter(F.array_sort(place_), lambda p, i: (i % F.col(f"{copies}_all")) == F.col(copies) - 1)
    rows = rows.withColumn(f"{copies}_all", F.count(F.lit(1)).over(Window.partitionBy(key, src)))
    rows = rows.withColumn(place_, F.explode(mine))
    return rows.orderBy(place_, key).select(*[F.col(f"`{c}`") for c in docs.columns])
