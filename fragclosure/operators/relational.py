"""Relational operators around the closures, each a thin plan over the DataFrame API."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

PHYSICAL = {"auto": None, "broadcast": "broadcast", "shuffle_hash": "shuffle_hash", "merge": "merge"}


# --- projection and selection --------------------------------------------------------------------------------
def relabel(df: DataFrame, mapping: dict[str, str]) -> DataFrame:
    return df.withColumnsRenamed(mapping)


def compose(left: DataFrame, right: DataFrame) -> DataFrame:
    """Outer ends of every pair of arcs that meet."""
    r = right.select(F.col("src").alias("_m"), F.col("dst").alias("_d"))
    return left.join(r, left["dst"] == F.col("_m")).select(left["src"], F.col("_d").alias("dst"))


def select_ends(df: DataFrame, sources: DataFrame | None = None, targets: DataFrame | None = None) -> DataFrame:
    if sources is not None:
        df = df.join(sources.select(F.col("node").alias("src")), "src", "left_semi")
    if targets is not None:
        df = df.join(targets.select(F.col("node").alias("dst")), "dst", "left_semi")
    return df


def in_fragments(df: DataFrame, frags: list[int]) -> DataFrame:
    return df.where(F.col("frag").isin(list(frags)))


def weight_between(df: DataFrame, low: int, high: int) -> DataFrame:
    return df.where(F.col("w").between(low, high))


# --- joins ---------------------------------------------------------------------------------------------------
def equi(left: DataFrame, right: DataFrame, on, how: str = "inner", physical: str = "auto") -> DataFrame:
    hint = PHYSICAL[physical]
    return left.join(right.hint(hint) if hint else right, on, how)


def semi(left: DataFrame, right: DataFrame, on) -> DataFrame:
    return left.join(right, on, "left_semi")


def anti(left: DataFrame, right: DataFrame, on) -> DataFrame:
    return left.join(right, on, "left_anti")


def outer(left: DataFrame, right: DataFrame, on) -> DataFrame:
    return left.join(right, on, "full_outer")


def cross(left: DataFrame, right: DataFrame, most: int = 1_000_000) -> DataFrame:
    """All pairs of two border-sized tables; larger ones are refused."""
    n = left.count() * right.count()
    if n > most:
        raise ValueError(f"{n} pairs: a cross join is for border-sized tables")
    return left.crossJoin(right)


def theta(left: DataFrame, right: DataFrame, on, condition: Column) -> DataFrame:
    """An equality with a further condition: the equality keeps it from being a nested loop."""
    return left.join(right, on).where(condition)


def range_join(points: DataFrame, ranges: DataFrame, key: str, low: str, high: str, width: int) -> DataFrame:
    """Points within [low, high): equality on buckets of ``width``, then the bounds."""
    p = points.withColumn("_b", F.floor(F.col(key) / width))
    r = ranges.where(F.col(low) < F.col(high)).withColumn("_b", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor((F.col(high) - 1) / width))))
    return p.join(r, "_b").where((F.col(key) >= F.col(low)) & (F.col(key) < F.col(high))).drop("_b")


def interval_join(left: DataFrame, right: DataFrame, by: list[str], width: int, ls="start", le="end", rs="start2", re="end2") -> DataFrame:
    """Overlapping half-open intervals: equality on buckets; a pair is kept in the bucket of its later start only."""
    cut = lambda d, s, e: d.where(F.col(s) < F.col(e)).withColumn("_b", F.explode(F.sequence(F.floor(F.col(s) / width), F.floor((F.col(e) - 1) / width))))
    both = cut(left, ls, le).join(cut(right, rs, re), [*by, "_b"])
    return both.where((F.col(ls) < F.col(re)) & (F.col(rs) < F.col(le)) & (F.col("_b") == F.floor(F.greatest(ls, rs) / width))).drop("_b")


def as_of(left: DataFrame, right: DataFrame, by: list[str], ts: str, value: str, tolerance: str | None = None) -> DataFrame:
    """Each left row with the last right ``value`` at or before its time; one sort by key, no join."""
    a = left.withColumn("_v", F.lit(None).cast(right.schema[value].dataType)).withColumn("_t", F.lit(None).cast(right.schema[ts].dataType)).withColumn("_l", F.lit(1))
    b = right.select(*by, ts, F.col(value).alias("_v"), F.col(ts).alias("_t")).withColumn("_l", F.lit(0))
    both = a.unionByName(b, allowMissingColumns=True)
    w = Window.partitionBy(*by).orderBy(ts, "_l").rowsBetween(Window.unboundedPreceding, 0)
    out = both.withColumn("_last", F.last(F.when(F.col("_l") == 0, F.struct("_v", "_t")), ignorenulls=True).over(w)).where("_l = 1")
    got = F.col("_last._v")
    if tolerance:
        got = F.when(F.col("_last._t") >= F.col(ts) - F.expr(f"INTERVAL {tolerance}"), got)
    return out.withColumn(value, got).select(*left.columns, value)


# --- aggregation ---------------------------------------------------------------------------------------------
def by(df: DataFrame, keys: list[str], **exprs: Column) -> DataFrame:
    return df.groupBy(*keys).agg(*[e.alias(n) for n, e in exprs.items()])


def rollup(df: DataFrame, keys: list[str], **exprs: Column) -> DataFrame:
    return df.rollup(*keys).agg(*[e.alias(n) for n, e in exprs.items()])


def cube(df: DataFrame, keys: list[str], **exprs: Column) -> DataFrame:
    return df.cube(*keys).agg(*[e.alias(n) for n, e in exprs.items()])


def grouping_sets(df: DataFrame, sets: list[list[str]], **exprs: Column) -> DataFrame:
    keys = sorted({k for s in sets for k in s})
    return df.groupingSets([[F.col(k) for k in s] for s in sets], *keys).agg(*[e.alias(n) for n, e in exprs.items()])


def pivot(df: DataFrame, row: str, col: str, values: list, expr: Column) -> DataFrame:
    return df.groupBy(row).pivot(col, values).agg(expr)


def distinct_count(df: DataFrame, keys: list[str], col: str, approx: bool = False, rsd: float = 0.05) -> DataFrame:
    return df.groupBy(*keys).agg((F.approx_count_distinct(col, rsd) if approx else F.count_distinct(col)).alias("n"))


def quantiles(df: DataFrame, keys: list[str], col: str, probs: list[float], accuracy: int | None = None) -> DataFrame:
    """(keys.., q, sd): the smallest values that a share ``probs`` of a group's rows do not exceed; estimates with an ``accuracy``.

    Exact ones come from running counts over a group's distinct values, so no group is gathered in memory.
    """
    if accuracy is not None:
        return df.groupBy(*keys).agg(F.percentile_approx(col, probs, accuracy).alias("q"), F.stddev(col).alias("sd"))
    w = Window.partitionBy(*keys)
    each = df.where(F.col(col).isNotNull()).groupBy(*keys, F.col(col).alias("_x")).agg(F.count("*").alias("_c"))
    upto = each.withColumn("_upto", F.sum("_c").over(w.orderBy("_x"))).withColumn("_n", F.sum("_c").over(w))
    least = [F.min(F.when(F.col("_upto") >= F.greatest(F.lit(1), F.ceil(F.col("_n") * p)), F.col("_x"))) for p in probs]
    found = upto.groupBy(*[F.col(k).alias(f"_{i}") for i, k in enumerate(keys)]).agg(F.array(*least).alias("q"))
    out = df.groupBy(*keys).agg(F.stddev(col).alias("sd"))
    same = [F.col(k).eqNullSafe(F.col(f"_{i}")) for i, k in enumerate(keys)]
    return out.join(found, reduce(Column.__and__, same, F.lit(True)), "left").select(*keys, "q", "sd")


# --- windows, order, sets ------------------------------------------------------------------------------------
def rank(df: DataFrame, part: list[str], order: list, kind: str = "row_number") -> DataFrame:
    f = {"row_number": F.row_number, "rank": F.rank, "dense_rank": F.dense_rank}[kind]
    return df.withColumn("rank", f().over(Window.partitionBy(*part).orderBy(*order)))


def shift(df: DataFrame, part: list[str], order: list, col: str, n: int, name: str = "shifted") -> DataFrame:
    w = Window.partitionBy(*part).orderBy(*order)
    return df.withColumn(name, F.lag(col, n).over(w) if n >= 0 else F.lead(col, -n).over(w))


def frame(df: DataFrame, part: list[str], order: list, expr: Column, rows: tuple | None = None, range_: tuple | None = None, name: str = "framed") -> DataFrame:
    w = Window.partitionBy(*part).orderBy(*order)
    w = w.rowsBetween(*rows) if rows else w.rangeBetween(*range_) if range_ else w
    return df.withColumn(name, expr.over(w))


def top_k(df: DataFrame, order: list, k: int, per: list[str] | None = None) -> DataFrame:
    """The first ``k`` rows, whole or for each group; Spark keeps k rows a task either way."""
    if not per:
        return df.orderBy(*order).limit(k)
    return df.withColumn("_r", F.row_number().over(Window.partitionBy(*per).orderBy(*order))).where(F.col("_r") <= k).drop("_r")


def nearest(df: DataFrame, k: int, key: str, vector: str, per: str, digits: int = 9, block: int = 2048) -> DataFrame:
    """(src, dst, s): each row's ``k`` others of its group ``per`` with the largest dot products, rounded; ties by key.

    Groups are cut into blocks by a hash of their keys. A task multiplies two blocks and keeps ``k`` for each row of
    the first; no pair becomes a row. A product with a null or a vector of another length is null and comes last.
    """
    import numpy as np
    import pyarrow as pa
    import pyarrow.compute as pc

    schema = pa.schema([("src", pa.int64()), ("dst", pa.int64()), ("s", pa.float64())])

    def matrix(t: pa.Table):
        col = t.column("x").combine_chunks()
        n = pc.fill_null(pc.list_value_length(col), -1).to_numpy().astype(np.int64)
        flat, width = col.flatten(), max(1, n.max())
        row = np.repeat(np.arange(len(n)), np.maximum(n, 0))
        x = np.zeros((len(n), width))
        at = np.arange(len(row)) - np.repeat(np.cumsum(np.maximum(n, 0)) - np.maximum(n, 0), np.maximum(n, 0))
        x[row, at] = pc.fill_null(flat, 0).to_numpy(zero_copy_only=False)
        n[row[pc.is_null(flat).to_numpy(zero_copy_only=False)]] = -1
        return x, n

    def run(a: pa.Table, b: pa.Table) -> pa.Table:
        if not a.num_rows or not b.num_rows:
            return schema.empty_table()
        b = b.sort_by("id")
        (x, m), (y, n), ids, own = matrix(a), matrix(b), b.column("id").to_numpy(), a.column("id").to_numpy()
        w = min(x.shape[1], y.shape[1])
        with np.errstate(all="ignore"):
            s = x[:, :w] @ y[:, :w].T
            scaled = np.floor(np.abs(s) * 10.0**digits + 0.5)
            s = np.where(np.isfinite(scaled), np.copysign(scaled, s) / 10.0**digits, s)
        low = -s
        low[np.isnan(s)] = -np.inf
        none = (m[:, None] != n[None, :]) | (n[None, :] < 0)
        low[none] = np.inf
        other = own[:, None] != ids[None, :]
        rank = np.where(other, low, np.nan)  # sorts behind all
        kth = np.partition(rank, min(k, len(ids)) - 1, axis=1)[:, min(k, len(ids)) - 1]
        i, j = np.nonzero(other & ((low <= kth[:, None]) | np.isnan(kth)[:, None]))
        order = np.lexsort((j, low[i, j], i))
        i, j = i[order], j[order]
        first = np.searchsorted(i, np.arange(len(own)))
        keep = np.arange(len(i)) - first[i] < k
        i, j = i[keep], j[keep]
        return pa.table([pa.array(own[i]), pa.array(ids[j]), pa.array(s[i, j], mask=none[i, j])], schema=schema)

    rows = df.where(F.col(per).isNotNull() & F.col(key).isNotNull()).select(F.col(per).alias("g"), F.col(key).cast("long").alias("id"), F.col(vector).cast("array<double>").alias("x"))
    sizes = rows.groupBy("g").agg(F.ceil(F.count("*") / block).cast("int").alias("n"))
    cut = rows.join(sizes, "g").withColumn("own", F.pmod(F.xxhash64("id"), F.col("n")).cast("int"))
    every = F.explode(F.sequence(F.lit(0), F.col("n") - 1))
    left = cut.select("g", F.col("own").alias("i"), every.alias("j"), "id", "x")
    right = cut.select("g", every.alias("i"), F.col("own").alias("j"), "id", "x")
    right = right.select(*[F.col(c).alias(c) for c in right.columns])  # other identities than the left side's
    made = left.groupBy("g", "i", "j").cogroup(right.groupBy("g", "i", "j")).applyInArrow(run, "src long, dst long, s double")
    return top_k(made, [F.desc("s"), "dst"], k, ["src"])


def sort(df: DataFrame, *order) -> DataFrame:
    return df.orderBy(*order)


def limit(df: DataFrame, n: int) -> DataFrame:
    return df.limit(n)


def union(a: DataFrame, b: DataFrame, all: bool = False) -> DataFrame:  # noqa: A002
    out = a.unionByName(b)
    return out if all else out.distinct()


def intersect(a: DataFrame, b: DataFrame, all: bool = False) -> DataFrame:  # noqa: A002
    return a.intersectAll(b) if all else a.intersect(b)


def minus(a: DataFrame, b: DataFrame, all: bool = False) -> DataFrame:  # noqa: A002
    return a.exceptAll(b) if all else a.subtract(b)


def symmetric_difference(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.subtract(b).unionByName(b.subtract(a))


# --- a fragment closed inside one task, as a table function ---------------------------------------------------
def register_sql(spark, fg=None, algebra=None) -> None:
    """Views ``frag_edges``, ``graph_edges``, ``border``, ``comp``, and the table function ``local_closure``."""
    import numpy as np
    import pyarrow as pa
    from pyspark.sql.functions import arrow_udtf

    from .local import Graph, _reach

    @arrow_udtf(returnType="frag int, src long, dst long")
    class LocalClosure:
        def __init__(self):
            self.parts = []

        def eval(self, batch: pa.RecordBatch):
            self.parts.append(batch.select(["frag", "src", "dst"]))
            return iter(())

        def terminate(self):
            if not self.parts:
                return
            t = pa.Table.from_batches(self.parts)
            g = Graph(t.column("src").to_numpy(), t.column("dst").to_numpy(), np.zeros(t.num_rows, np.int8), np.empty(0, np.int64))
            frag, halts, made, out = t.column("frag")[0].as_py(), np.zeros(len(g.nodes), bool), 0, []
            for s in range(len(g.nodes)):
                out.append((s, _reach(g, s, halts, None, 0)))
                made += len(out[-1][1])
                if made > 500_000 or s + 1 == len(g.nodes):
                    src = np.repeat(g.nodes[[x for x, _ in out]], [len(to) for _, to in out])
                    dst = g.nodes[np.concatenate([to for _, to in out])]
                    yield pa.table([pa.array(np.full(len(src), frag, np.int32)), pa.array(src), pa.array(dst)], ["frag", "src", "dst"])
                    made, out = 0, []

    spark.udtf.register("local_closure", LocalClosure)
    if fg is not None:
        fg.edges.createOrReplaceTempView("frag_edges")
        fg.edges.select("src", "dst", "w").createOrReplaceTempView("graph_edges")
        fg.border.createOrReplaceTempView("border")
        if algebra is not None:
            fg.complement(algebra).createOrReplaceTempView("comp")
