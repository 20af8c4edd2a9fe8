"""Traffic of a partition on a 3D torus: placement, packets, routes, hotspots."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from curvemesh.functions.curves import curve_cell
from curvemesh.operators.components import smallest_reachable
from curvemesh.operators.grid import idiv
from curvemesh.scratch import cut
from curvemesh.spec import CurveSpec

Dims = tuple[int, int, int]
PAYLOAD = 224


def place(parts: DataFrame, dims: Dims, cpus_per_node: int = 2, mapping: str = "linear") -> DataFrame:
    """``(part, node, tx, ty, tz)``. ``mapping``: 'linear' (x fastest), 'yfirst', 'curve' (planes filled along a
    curve, square x-y planes only) or 'shuffled' (by hash)."""
    x, y, z = dims
    slot = idiv(F.col("part"), cpus_per_node)
    if mapping == "shuffled":
        # a fixed permutation: multiply by a number prime to the node count
        slot = slot * _coprime(x * y * z) % (x * y * z)
    in_plane, tz = slot % (x * y), idiv(slot, x * y)
    if mapping in ("linear", "shuffled"):
        tx, ty = slot % x, idiv(slot, x) % y
    elif mapping == "yfirst":
        tx, ty = idiv(in_plane, y), in_plane % y
    elif mapping == "curve":
        cell = curve_cell(in_plane, CurveSpec.of(x))
        tx, ty = cell["x"], cell["y"]
    else:
        raise ValueError(f"unknown mapping {mapping!r}")
    rows = parts.select("part", tx.cast("bigint").alias("tx"), ty.cast("bigint").alias("ty"), tz.alias("tz"))
    return rows.select("part", (F.col("tx") + F.col("ty") * x + F.col("tz") * (x * y)).alias("node"), "tx", "ty", "tz")


def _coprime(n: int) -> int:
    from math import gcd

    k = n * 5 // 8
    while gcd(k, n) != 1:
        k += 1
    return k


def packets(size: Column) -> Column:
    """Packets of a message: 224 bytes each, two more for a message above 1000 bytes."""
    return (F.ceil(size / F.lit(PAYLOAD)) + F.when(size > 1000, 2).otherwise(0)).cast("bigint")


def offset(a: Column, b: Column, n: int) -> Column:
    """Signed steps from a to b the shorter way round (half-way goes up)."""
    d = F.pmod(b - a, F.lit(n))
    return F.when(d * 2 <= n, d).otherwise(d - n)


def routed(messages: DataFrame, placed: DataFrame, dims: Dims) -> DataFrame:
    """Messages with packets, places of both ends, signed offsets and ``hops``."""
    a = placed.select(F.col("part").alias("src"), *[F.col(c).alias(f"a{c}") for c in ("node", "tx", "ty", "tz")])
    b = placed.select(F.col("part").alias("dst"), *[F.col(c).alias(f"b{c}") for c in ("node", "tx", "ty", "tz")])
    m = messages.withColumn("packets", packets(F.col("bytes"))).join(a, "src").join(b, "dst")
    for axis, n in zip("xyz", dims, strict=True):
        m = m.withColumn(f"d{axis}", offset(F.col(f"at{axis}"), F.col(f"bt{axis}"), n))
    return m.withColumn("hops", F.abs("dx") + F.abs("dy") + F.abs("dz"))


def _leg(axis: str, d: Column, fixed: dict[str, Column], dims: Dims, name: Column, load: Column):
    """The link out of the node that a message is at after ``i`` steps along ``axis``."""

    def hop(i: Column) -> Column:
        at = {**fixed, axis: F.pmod(F.col(f"at{axis}") + F.signum(d).cast("bigint") * i, F.lit(dims["xyz".index(axis)]))}
        return F.struct((at["x"] + at["y"] * dims[0] + at["z"] * (dims[0] * dims[1])).alias("node"), name.alias("direction"), load.alias("packets"))

    return hop


def link_load(routes: DataFrame, dims: Dims, routing: str = "ordered", threshold: int = 1000) -> DataFrame:
    """``(node, direction, packets)`` of the links out of each node, shortest way, x then y then z.

    'adaptive' spreads messages above ``threshold`` bytes over all six orders of the axes, a sixth of the packets each; loads are
    then in sixths of packets. One row a hop before a partial aggregation.
    """
    orders = ["xyz"] if routing == "ordered" else ["xyz", "xzy", "yxz", "yzx", "zxy", "zyx"]
    small, big = (F.lit(1), None) if routing == "ordered" else (F.lit(6), F.lit(1))
    legs = []
    for k, order in enumerate(orders):
        weight = small if big is None else F.when(F.col("bytes") > threshold, big).otherwise(small if k == 0 else F.lit(0))
        done: list[str] = []
        for axis in order:
            d = F.col(f"d{axis}")
            fixed = {c: F.col(f"bt{c}") if c in done else F.col(f"at{c}") for c in "xyz"}
            hops = F.when(F.abs(d) > 0, F.sequence(F.lit(0).cast("bigint"), F.abs(d) - 1)).otherwise(F.array().cast("array<bigint>"))
            name = F.when(d > 0, F.lit(axis.upper() + "+")).otherwise(F.lit(axis.upper() + "-"))
            legs.append(F.transform(hops, _leg(axis, d, fixed, dims, name, F.col("packets") * weight)))
            done.append(axis)
    rows = routes.select(F.explode(F.concat(*legs)).alias("h")).select("h.*").filter("packets > 0")
    return rows.groupBy("node", "direction").agg(F.sum("packets").alias("packets"))


def network_summary(routes: DataFrame, dims: Dims) -> DataFrame:
    """``(n_messages, i_avg, sigma, mean_hops, max_hops)``: injected packets a node, link packets a node, their ratio, and the
    longest way. Messages inside a node are left out."""
    nodes = dims[0] * dims[1] * dims[2]
    away = routes.filter("hops > 0")
    s = away.agg(F.count("*").alias("n_messages"), F.sum("packets").alias("p"), F.sum(F.col("packets") * F.col("hops")).alias("ph"), F.max("hops").alias("max_hops"))
    return s.select("n_messages", (F.col("p") / nodes).alias("i_avg"), (F.col("ph") / nodes).alias("sigma"), F.try_divide("ph", "p").alias("mean_hops"), "max_hops")


def diameter(dims: Dims) -> int:
    """Longest of all shortest ways on the torus."""
    return sum(n // 2 for n in dims)


def link_max(load: DataFrame) -> DataFrame:
    return load.groupBy("direction").agg(F.max("packets").alias("max_packets"), F.sum("packets").alias("all_packets"))


def hotspots(load: DataFrame, frac_percent: int = 90) -> DataFrame:
    """Links within 10 % of the largest load of the whole network."""
    top = load.agg(F.max("packets").alias("top"))
    return load.crossJoin(F.broadcast(top)).filter(F.col("packets") * 100 >= F.col("top") * frac_percent).drop("top")


def hotspot_regions(load: DataFrame, dims: Dims, frac_percent: int = 90) -> DataFrame:
    """``(region, n_nodes)``: connected groups of hot nodes on the torus, named by the smallest node."""
    x, y, z = dims
    hot = cut(hotspots(load, frac_percent).select("node").distinct(), "hot")
    tx, ty, tz = F.col("node") % x, idiv(F.col("node"), x) % y, idiv(F.col("node"), x * y)
    near = [F.pmod(tx + d, F.lit(x)) + ty * x + tz * (x * y) for d in (-1, 1)] + [tx + F.pmod(ty + d, F.lit(y)) * x + tz * (x * y) for d in (-1, 1)] + [tx + ty * x + F.pmod(tz + d, F.lit(z)) * (x * y) for d in (-1, 1)]
    edges = hot.select(F.col("node").alias("a"), F.explode(F.array(*near)).alias("b")).join(hot, F.col("b") == F.col("node")).select("a", "b")
    return smallest_reachable(hot, edges).groupBy(F.col("label").alias("region")).agg(F.count("*").alias("n_nodes"))


def message_histogram(messages: DataFrame, width: int = 64) -> DataFrame:
    """``(bucket, n_messages, bytes)`` by message size."""
    return messages.groupBy((idiv(F.col("bytes"), width) * width).alias("bucket")).agg(F.count("*").alias("n_messages"), F.sum("bytes").alias("bytes"))


def parts_range(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n).select(F.col("id").cast("int").alias("part"))
