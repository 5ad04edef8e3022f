"""Shared pieces: row keys, lower-casing, checked broadcasts, rolling hashes, connected components."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from utilseq.session import cut, written

#: Largest side, in bytes, that is ever broadcast; beyond it every operator joins by shuffle.
BROADCAST_BYTES = 48 << 20
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def ascii_lower(col: Column) -> Column:
    """Lower-case A-Z only."""
    return F.translate(col, UPPER, LOWER)


def body(docs: DataFrame) -> Column:
    """The text as UTF-8 bytes, null as empty."""
    return F.coalesce(F.col("text"), F.lit("")).cast("binary")


def with_row_key(docs: DataFrame, *columns, name: str = "rid") -> DataFrame:
    """``columns`` plus ``name``, a key that is unique per row and the same in every later read.

    Where doc_id is unique and never null it is the key itself and nothing is written. Otherwise the rows are numbered
    once and kept in the shared folder, because a number given again in a second read could land on another row.
    """
    ids = docs.select("doc_id")
    clash = ids.groupBy("doc_id").count().where("count > 1 or doc_id is null")
    if clash.isEmpty():
        return docs.select(F.col("doc_id").cast("bigint").alias(name), *columns)
    return written(docs.select(F.monotonically_increasing_id().alias(name), *columns), "keyed")


#: Row key beside a caller's own columns, whatever they are called.
KEY = "utilseq_row_key"


def keep_rows(docs: DataFrame, decide) -> DataFrame:
    """``docs`` without the rows that ``decide`` drops, columns unchanged.

    ``decide`` gets (doc_id, text), with a unique key as doc_id, and returns (doc_id, kept). The dropped keys, never the
    texts, decide the join: broadcast within the limit, by shuffle beyond it.
    """
    keyed = with_row_key(docs, *docs.columns, name=KEY)
    decided = decide(keyed.select(F.col(KEY).alias("doc_id"), "text"))
    dropped = cut(decided.where(~F.col("kept")).select(F.col("doc_id").alias(f"{KEY}_dropped")))
    return keyed.join(small(dropped, 32), F.col(KEY) == F.col(f"{KEY}_dropped"), "left_anti").select(*[F.col(f"`{c}`") for c in docs.columns])


def small(df: DataFrame, row_bytes: int | Column, rows: int | None = None) -> DataFrame:
    """``df`` with a broadcast hint if its rows fit ``BROADCAST_BYTES``; else unchanged, so joins shuffle.

    ``row_bytes``: the size of a row, or, where rows hold texts or arrays of any length, an expression that is summed.
    """
    if isinstance(row_bytes, Column):
        size = df.agg(F.sum(row_bytes.cast("bigint"))).first()[0] or 0
    else:
        size = (df.count() if rows is None else rows) * row_bytes
    return F.broadcast(df) if size <= BROADCAST_BYTES else df


def gear_table(seed: int = 20_24) -> np.ndarray:
    """256 fixed random 64-bit words from a splitmix generator."""
    mask, x, out = (1 << 64) - 1, seed, []
    for _ in range(256):
        x = (x + 0x9E3779B97F4A7C15) & mask
        z = ((x ^ (x >> 30)) * 0xBF58476D1CE4E5B9) & mask
        z = ((z ^ (z >> 27)) * 0x94D049BB133111EB) & mask
        out.append(z ^ (z >> 31))
    return np.array(out, dtype=np.uint64)


GEAR = gear_table()


def gear_hash(data: np.ndarray, window: int = 64) -> np.ndarray:
    """Gear hash at every position over the last ``window`` (a power of two up to 64) bytes, by doubling.

    h[i] = sum of GEAR[data[i - j]] << j: what the byte-at-a-time recurrence h = (h << 1) + GEAR[b] holds. Positions
    before a full window hash what there is.
    """
    h, span = GEAR[data], 1
    while span < window:
        out = h.copy()
        out[span:] += h[:-span] << np.uint64(span)
        h, span = out, span * 2
    return h


def mix(h: np.ndarray) -> np.ndarray:
    """Scramble so that every bit depends on the whole window."""
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15)
    h ^= h >> np.uint64(29)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(32))


#: Edges whose components the driver may find, 16 bytes each.
HELD_EDGES = 500_000


def joined_nodes(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Nodes of the edges (a, b) in order, and the smallest node of each one's component.

    Roots hang below the smallest root they meet, and all paths are shortened, until no edge joins two roots.
    """
    nodes, at = np.unique(np.concatenate((a, b)), return_inverse=True)
    a, b, root = at[: len(a)], at[len(a) :], np.arange(len(nodes))
    while True:
        low, high = np.minimum(root[a], root[b]), np.maximum(root[a], root[b])
        apart = low < high
        if not apart.any():
            return nodes, nodes[root]
        np.minimum.at(root, high[apart], low[apart])
        while (up := root[root]).tobytes() != root.tobytes():
            root = up


def components(edges: DataFrame, held: int = 0) -> DataFrame:
    """(node, root) with the smallest node of each connected component, from edges (a, b) of bigints.

    Up to ``held`` different edges come to the driver, which joins them in arrays: every round of joins costs it eight
    exchanges with their plans and threads, hundreds of MB where few edges need many rounds. More edges are joined by rounds:

    Alternating large-star and small-star rounds: each is an aggregation by node, where a hub only gathers a minimum, and
    a join that gives this minimum to the hub's neighbours, whose partition adaptive execution splits when it is skewed.
    The number of rounds is logarithmic in practice. Every round is cut in the shared folder.
    """
    links = cut(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct())
    if held and links.count() <= held:
        found = links.toArrow()
        node, root = joined_nodes(*(found.column(c).to_numpy() for c in ("a", "b")))
        return edges.sparkSession.createDataFrame(pa.table({"node": node, "root": root}))
    last = None
    while True:
        both = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.min("b").alias("m"))
        low = low.select(F.col("a").alias("u"), F.least("a", "m").alias("m"))
        large = both.join(low, F.col("a") == F.col("u")).where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        down = large.groupBy("a").agg(F.min("b").alias("m"))
        small_ = large.join(down.withColumnRenamed("a", "u"), F.col("a") == F.col("u")).select(F.explode(F.array(F.struct("a", F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("x")).select("x.a", "x.b")
        links = cut(small_.where("a <> b").distinct())
        state = links.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if tuple(state) == last:
            break
        last = tuple(state)
    roots = links.groupBy("a").agg(F.min("b").alias("root")).select(F.col("a").alias("node"), "root")
    return roots.unionByName(roots.select(F.col("root").alias("node"), "root").distinct())
