"""Edges (src, dst), their symmetric form, degrees, adjacency and checks."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import rank
from . import dense

DENSE = 1000  # rows of a group from which pairs are made by bitmaps


def undirect(arcs: DataFrame) -> DataFrame:
    """One row (src < dst) for each linked pair; loops and repeats go."""
    pair = arcs.where("src <> dst").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"))
    return pair.distinct()


def symmetric(edges: DataFrame) -> DataFrame:
    """Both directions of each edge, from one scan; further columns are kept."""
    rest = [c for c in edges.columns if c not in ("src", "dst")]
    ways = F.array(F.struct(F.col("src").alias("a"), F.col("dst").alias("b")), F.struct(F.col("dst").alias("a"), F.col("src").alias("b")))
    return edges.select(F.explode(ways).alias("e"), *rest).select(F.col("e.a").alias("src"), F.col("e.b").alias("dst"), *rest)


def nodes_of(edges: DataFrame) -> DataFrame:
    if dense.is_linked(edges):
        return dense.nodes(edges)
    return edges.select(F.explode(F.array("src", "dst")).alias("node")).distinct()


def degrees(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("node")).groupBy("node").agg(F.count(F.lit(1)).alias("degree"))


def degree_histogram(edges: DataFrame) -> DataFrame:
    return degrees(edges).groupBy("degree").agg(F.count(F.lit(1)).alias("nodes"))


def adjacency(sym: DataFrame, chunk: int = 4096) -> DataFrame:
    """(node, chunk, nbrs): lists of about `chunk` ids at most, so a hub is many rows.

    A neighbour's chunk follows from its hash and the node's degree, hence no list is built
    of more than one chunk.
    """
    deg = sym.groupBy("src").agg(F.count(F.lit(1)).alias("_deg"))
    big = deg.where(F.col("_deg") > chunk).select("src", F.ceil(F.col("_deg") * 2 / chunk).cast("int").alias("_parts"))
    # few nodes are big; Spark broadcasts them if they are small enough
    part = F.when(F.col("_parts").isNull(), 0).otherwise(F.pmod(F.xxhash64("dst"), F.col("_parts")).cast("int"))
    return sym.join(big, "src", "left").groupBy(F.col("src").alias("node"), part.alias("chunk")).agg(F.collect_list("dst").alias("nbrs"))


def project(rows: DataFrame, item: str, group: str, most: int | None = None, keep_bits: bool = False) -> DataFrame:
    """Edges between all items of a common group, of any size; with `most` a larger group fails the job.

    Groups are joined with themselves.  If one has more than DENSE rows, the same pair comes from many
    groups, and all of them go through bitmaps (`dense.project`); with keep_bits they stay bitmaps (`dense.linked`), which
    `propagate.run` takes in place of edges.
    """
    both = rows.select(F.col(item).cast("long").alias("_i"), F.col(group).alias("_g"))
    kept = pairs = both.distinct()
    if most is not None:
        size = pairs.groupBy("_g").agg(F.count(F.lit(1)).alias("_n"))
        large = F.raise_error(F.concat(F.lit(f"a group of more than {most} items: "), F.col("_g").cast("string")))
        kept = pairs.join(size.where(F.when(F.col("_n") > most, large.cast("boolean")).otherwise(True)).select("_g"), "_g", "left_semi")
    longest = both.where(F.col("_g").isNotNull()).groupBy("_g").agg(F.count(F.lit(1)).alias("_n")).agg(F.max("_n")).first()[0] or 0
    if longest > DENSE:
        return dense.linked(kept) if keep_bits else dense.project(kept)
    a, b = kept.alias("a"), kept.alias("b")
    met = a.join(b, (F.col("a._g") == F.col("b._g")) & (F.col("a._i") < F.col("b._i")))
    return met.select(F.col("a._i").alias("src"), F.col("b._i").alias("dst")).distinct()


def bipartite(pairs: DataFrame, left: str, right: str) -> DataFrame:
    """Edges between two kinds of ids, told apart as even and odd numbers."""
    return undirect(pairs.select((F.col(left) * 2).alias("src"), (F.col(right) * 2 + 1).alias("dst")))


def induced(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """Edges with both ends among the nodes."""
    a, b = nodes.select(F.col("node").alias("src")), nodes.select(F.col("node").alias("dst"))
    return edges.join(a, "src", "left_semi").join(b, "dst", "left_semi").select("src", "dst")


def ego(edges: DataFrame, node: int) -> DataFrame:
    """The subgraph of a node and its neighbours."""
    near = symmetric(edges).where(F.col("src") == node).select(F.col("dst").alias("node"))
    return induced(edges, near.union(edges.sparkSession.createDataFrame([(node,)], "node long")).distinct())


def validate(edges: DataFrame, nodes: DataFrame | None = None) -> DataFrame:
    """Counts of nulls, loops, repeated edges and ends that are no nodes."""
    null = F.col("src").isNull() | F.col("dst").isNull()
    one = edges.agg(F.count_if(null).alias("nulls"), F.count_if(F.col("src") == F.col("dst")).alias("loops"))
    pair = edges.where(~null).groupBy(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).agg(F.count(F.lit(1)).alias("n"))
    two = pair.agg(F.coalesce(F.sum(F.col("n") - 1), F.lit(0)).alias("repeats"))
    out = one.crossJoin(two)  # one row each
    if nodes is not None:
        ends = edges.where(~null).select(F.explode(F.array("src", "dst")).alias("node"))
        out = out.crossJoin(ends.join(nodes.select("node"), "node", "left_anti").agg(F.count(F.lit(1)).alias("dangling")))
    return out


def with_shards(edges: DataFrame, shard_map: DataFrame) -> DataFrame:
    """edges with the shards si, sj of their ends; both ends need a shard."""
    a = shard_map.select(F.col("node").alias("src"), F.col("shard").alias("si"))
    b = shard_map.select(F.col("node").alias("dst"), F.col("shard").alias("sj"))
    return edges.join(a, "src").join(b, "dst")


def filter_edges(edges: DataFrame, shard_map: DataFrame, kind: str = "local") -> DataFrame:
    """Edges inside a shard (local) or between shards (cut)."""
    same = F.col("si") == F.col("sj")
    return with_shards(edges, shard_map).where(same if kind == "local" else ~same).select("src", "dst")


def _draw(col: str, seed: int):
    """A number below 1000 from an id, the same in every engine."""
    return F.pmod(F.floor(rank.hashed(col, seed) / 1024), F.lit(1000))


def sample_nodes(df: DataFrame, permille: int, seed: int = 0, col: str = "node") -> DataFrame:
    """The rows whose id falls in a hashed share; the same ids on every run."""
    return df.where(_draw(col, seed) < permille)


def sample_strata(df: DataFrame, col: str, permille: dict, seed: int = 0, node: str = "node") -> DataFrame:
    """A hashed share of the rows of each stratum; strata that are not named are left out."""
    share = F.lit(0)
    for value, p in permille.items():
        share = F.when(F.col(col) == F.lit(value), F.lit(p)).otherwise(share)
    return df.where(_draw(node, seed) < share)


def project_groups(rows: DataFrame, item: str, group: str, pairs_up_to: int) -> DataFrame:
    """(src, dst, grp) for all items of a common group, exactly: grp is null for a pair of a group of at most `pairs_up_to` items.

    A larger group is one link (smallest item, member) for each other member, with the group's name in grp:
    any two ends of one grp are a pair.  So the output grows with the memberships and not with their squares.
    """
    one = rows.select(F.col(item).cast("long").alias("item"), F.col(group).alias("grp")).where(F.col("item").isNotNull() & F.col("grp").isNotNull()).distinct()
    size = one.groupBy("grp").agg(F.count(F.lit(1)).alias("_n"), F.min("item").alias("_first")).where("_n >= 2")
    held = one.join(size, "grp")
    small, large = held.where(F.col("_n") <= pairs_up_to), held.where(F.col("_n") > pairs_up_to)
    a, b = small.select("grp", F.col("item").alias("src")), small.select("grp", F.col("item").alias("dst"))
    pairs = a.join(b, "grp").where(F.col("src") < F.col("dst")).select("src", "dst").distinct()
    links = large.where(F.col("item") > F.col("_first")).select(F.col("_first").alias("src"), F.col("item").alias("dst"), "grp")
    return pairs.withColumn("grp", F.lit(None).cast("string")).unionByName(links)


def spread_groups(whole: DataFrame) -> DataFrame:
    """The pairs (src, dst) that `project_groups` stands for; as many as there are."""
    links = whole.where(F.col("grp").isNotNull())
    member = links.select("grp", F.col("src").alias("item")).union(links.select("grp", F.col("dst").alias("item"))).distinct()
    a, b = member.select("grp", F.col("item").alias("src")), member.select("grp", F.col("item").alias("dst"))
    return whole.where(F.col("grp").isNull()).select("src", "dst").union(a.join(b, "grp").where(F.col("src") < F.col("dst")).select("src", "dst")).distinct()
