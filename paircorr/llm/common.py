"""What the training-data operators share: text rules, storage, components."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from paircorr.functions.storage import discard, shared_dir, ship, written

#: The white space of every word and line contract, and the letters that are lower-cased.
SPACES = " \t\n\x0b\x0c\r"
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = "abcdefghijklmnopqrstuvwxyz"


def ascii_lower(c: Column) -> Column:
    """Lower-case A-Z only."""
    return F.translate(c, UPPER, LOWER)


def widened(schema: StructType, more: str) -> StructType:
    """A new schema with further fields, as in ``a double, b string``."""
    out = StructType(list(schema.fields))
    for part in more.split(","):
        name, kind = part.split()
        out = out.add(name, kind)
    return out


def held_remainder(id_col: str, modulus: int) -> Column:
    """crc32 of the id as text, modulo ``modulus``; null ids give null."""
    return F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(modulus))


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """Connected components of ``edges(a, b)``: one row ``(id, root)`` per node, root = smallest id reachable.

    Alternates two min-label contractions. Every step is a partially aggregated ``min`` per node and
    a join that AQE can split, so a node with very many neighbours never meets in one task; each
    round ends in a written table. Self loops and null ends are ignored; an empty input gives no row.
    """
    e = written(
        edges.where("a is not null and b is not null and a <> b")
        .select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v"))
        .distinct(),
        "cc",
    )
    nodes = written(e.select(F.col("u").alias("id")).unionByName(e.select(F.col("v").alias("id"))).distinct(), "cc-nodes")
    before = None
    for _ in range(max_rounds):
        last = e
        # each u points at neighbours v < u; hang the larger neighbours of every node on its minimum
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        big = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        big = big.where("u <> v").distinct()
        # then hang the smaller neighbours of every node, and the node itself, on their minimum
        low = big.groupBy("u").agg(F.min("v").alias("m"))
        small = (
            big.join(low, "u")
            .select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("s"))
            .select("s.u", "s.v")
            .where("u <> v")
            .distinct()
        )
        e = written(small, "cc")
        discard(last)
        now = e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == before:
            break
        before = now
    else:
        raise RuntimeError("components did not settle")
    root = e.groupBy("u").agg(F.min("v").alias("root"))
    return nodes.join(root, nodes.id == root.u, "left").select("id", F.coalesce("root", "id").alias("root"))


__all__ = ["LOWER", "SPACES", "UPPER", "ascii_lower", "components", "discard", "held_remainder", "shared_dir", "ship", "widened", "written"]
