"""The cut tree in closed form.

Cutting the weakest gap and both halves in turn gives each gap a node: the stretch of units it splits. The
node of gap i reaches left to the nearest gap that is not stronger, and right to the nearest weaker one
(ties cut leftmost first), so every granularity is a comparison with the node's length and nothing recurses.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SPAN = "array<struct<ix:int,span_lo:int,span_hi:int,span_len:int,depth:int>>"


def collect(scored: DataFrame, sents: DataFrame) -> DataFrame:
    """sent_id, units, n, g (gaps in order, with their strength) from rows of sent_id, ix, ias."""
    g = scored.groupBy("sent_id").agg(F.array_sort(F.collect_list(F.struct("ix", "ias"))).alias("g"))
    return sents.join(g, "sent_id", "left").withColumn("g", F.coalesce("g", F.array().cast("array<struct<ix:int,ias:double>>")))


def span_structs(g: Column, n: Column) -> Column:
    """Nodes of an array of (ix, ias), by higher-order functions: quadratic in a sentence, no Python."""
    lo = lambda x: F.coalesce(F.array_max(F.transform(F.filter(g, lambda y: (y["ix"] < x["ix"]) & (y["ias"] <= x["ias"])), lambda y: y["ix"])), F.lit(0))
    hi = lambda x: F.coalesce(F.array_min(F.transform(F.filter(g, lambda y: (y["ix"] > x["ix"]) & (y["ias"] < x["ias"])), lambda y: y["ix"])), n)
    nodes = F.transform(g, lambda x: F.struct(x["ix"].alias("ix"), lo(x).alias("a"), hi(x).alias("b")))
    within = lambda all_, x: F.size(F.filter(all_, lambda y: (y["a"] <= x["a"]) & (y["b"] >= x["b"]))) - 1
    full = lambda all_: F.transform(all_, lambda x: F.struct(x["ix"].alias("ix"), x["a"].alias("span_lo"), x["b"].alias("span_hi"), (x["b"] - x["a"]).alias("span_len"), within(all_, x).alias("depth")))
    return F.transform(F.array(nodes), lambda a: full(a))[0]


def spans(collected: DataFrame, how: str = "expressions") -> DataFrame:
    """sent_id, units, n, spans. how: 'expressions' for short sentences, 'arrow' for any length (linear)."""
    if how == "expressions":
        return collected.select("sent_id", "units", "n", span_structs(F.col("g"), F.col("n")).alias("spans"))

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for b in batches:
            out = []
            for g, n in zip(b.column("g").to_pylist(), b.column("n").to_pylist()):
                out.append([dict(zip(("ix", "span_lo", "span_hi", "span_len", "depth"), (i + 1, lo, hi, hi - lo, d))) for i, (lo, hi, d) in enumerate(nodes([x["ias"] for x in g], n))])
            kind = pa.list_(pa.struct([(k, pa.int32()) for k in ("ix", "span_lo", "span_hi", "span_len", "depth")]))
            yield pa.RecordBatch.from_arrays([b.column("sent_id"), b.column("units"), b.column("n"), pa.array(out, kind)], names=["sent_id", "units", "n", "spans"])

    return collected.select("sent_id", "units", "n", "g").mapInArrow(run, f"sent_id string, units array<string>, n int, spans {SPAN}")


def nodes(ias: list[float], n: int) -> list[tuple[int, int, int]]:
    """(lo, hi, depth) of each gap by one pass with a stack."""
    m = len(ias)
    lo, hi, up = [0] * m, [n] * m, [-1] * m
    stack: list[int] = []
    for i, s in enumerate(ias):
        last = -1
        while stack and ias[stack[-1]] > s:
            last = stack.pop()
            hi[last] = i + 1
        if last >= 0:
            up[last] = i
        lo[i] = stack[-1] + 1 if stack else 0
        up[i] = stack[-1] if stack else -1
        stack.append(i)
    depth = [-1] * m
    for i in range(m):
        path = []
        while i >= 0 and depth[i] < 0:
            path.append(i)
            i = up[i]
        d = depth[i] if i >= 0 else -1
        for j in reversed(path):
            d += 1
            depth[j] = d
    return list(zip(lo, hi, depth))
