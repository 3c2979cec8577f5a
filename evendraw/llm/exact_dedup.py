"""Exact dedup by deterministic block naming, native.

A normalised text is cut into blocks of a fixed number of characters. The
distinct blocks are sorted and get integer names; then adjacent names are paired
and the distinct pairs named in turn, until each document has one name. A name
stands for one content only, so equal identities mean equal texts, without
trusting any hash.

Long blocks are shuffled once, for the naming. Documents find the names of their
blocks through a 128-bit key; before it is used, the named blocks are checked to
have pairwise different keys, else the next salt is tried, so the lookup is exact.

Cases: null counts as the empty text; empty texts are one group. Rows that repeat
an id are separate rows; of a group's rows with the largest id, the last in row
order stays, so exactly one row of a group stays. Null ids lose against any id.
An empty table gives an empty result. Extra columns are ignored.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textcols import ascii_lower
from .workspace import Workspace

BLOCK_CHARS = 4096


def _key(block, salt: int):
    return [F.xxhash64(block).alias("h1"), F.xxhash64(F.lit(salt), block).alias("h2")]


def _named_blocks(ws: Workspace, blocks: DataFrame) -> tuple[DataFrame, int]:
    """(h1, h2, name) for each distinct block, and the salt that separates them."""
    for salt in range(64):
        sorted_blocks = blocks.groupBy("block").agg(F.lit(1).alias("one")).sortWithinPartitions("block")
        names = ws.put("names", sorted_blocks.select(*_key(F.col("block"), salt), F.monotonically_increasing_id().alias("name")))
        if names.groupBy("h1", "h2").count().filter("count > 1").isEmpty():
            return names, salt
    raise RuntimeError("no salt separates the blocks")


def identities(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id", block_chars: int = BLOCK_CHARS) -> DataFrame:
    """(rid, doc_id, text_sha256, level, name): rows with equal (level, name), and
    only those, have equal normalised texts."""
    ws = Workspace(docs.sparkSession)
    text = docs.select(
        F.monotonically_increasing_id().alias("rid"),
        F.col(id_col).cast("long").alias("doc_id"),
        ascii_lower(F.coalesce(F.col(text_col), F.lit(""))).alias("t"),
    )
    cut = F.regexp_extract_all("t", F.lit(f"(?s).{{1,{int(block_chars)}}}"), F.lit(0))
    names, salt = _named_blocks(ws, text.select(F.explode(cut).alias("block")))
    rows = ws.put(
        "rows",
        text.select("rid", "doc_id", F.sha2("t", 256).alias("text_sha256"), cut.alias("b")).select(
            "rid", "doc_id", "text_sha256", F.transform("b", lambda b: F.struct(*_key(b, salt))).alias("keys")
        ),
    )
    placed = (
        rows.select("rid", F.size("keys").alias("n"), F.posexplode("keys").alias("idx", "k"))
        .select("rid", "n", "idx", F.col("k.h1").alias("h1"), F.col("k.h2").alias("h2"))
        .join(names, ["h1", "h2"])
        .select("rid", "n", "idx", "name")
    )
    level = ws.put("level0", placed)
    ws.drop("names")
    done, depth = [rows.filter(F.size("keys") == 0).select("rid", F.lit(-1).alias("level"), F.lit(0).cast("long").alias("name"))], 0
    widest = level.agg(F.max("n")).first()[0] or 0
    while widest:
        done.append(level.filter("n = 1").select("rid", F.lit(depth).alias("level"), "name"))
        if widest == 1:
            break
        depth += 1
        pairs = (
            level.filter("n > 1")
            .groupBy("rid", F.expr("idx div 2").alias("idx"))
            .agg(
                F.max(F.expr("(n + 1) div 2")).alias("n"),
                F.max(F.expr("if(idx % 2 = 0, name, null)")).alias("a"),
                F.coalesce(F.max(F.expr("if(idx % 2 = 1, name, null)")), F.lit(-1)).alias("b"),
            )
        )
        pairs = ws.put(f"pairs{depth}", pairs)
        named = ws.put(
            f"names{depth}",
            pairs.groupBy("a", "b").agg(F.lit(1).alias("one")).sortWithinPartitions("a", "b").select("a", "b", F.monotonically_increasing_id().alias("name")),
        )
        level = ws.put(f"level{depth}", pairs.join(named, ["a", "b"]).select("rid", "n", "idx", "name"))
        ws.drop(f"pairs{depth}")
        ws.drop(f"names{depth}")
        widest = (widest + 1) // 2
    return rows.select("rid", "doc_id", "text_sha256").join(reduce(DataFrame.unionByName, [d.select("rid", F.col("level").cast("int").alias("level"), "name") for d in done]), "rid")


def exact_groups(docs: DataFrame, **kw) -> DataFrame:
    """One row per row of docs: doc_id, keep_id, group_size, kept, text_sha256."""
    named = identities(docs, **kw)
    groups = named.groupBy("level", "name").agg(F.max(F.struct(F.col("doc_id"), F.col("rid"))).alias("top"), F.count(F.lit(1)).alias("group_size"))
    # written first, so that the join's sides are plain exchanges and a large group's rows can be split
    groups = Workspace(docs.sparkSession).put("groups", groups)
    return named.join(groups, ["level", "name"]).select(
        "doc_id",
        F.col("top.doc_id").alias("keep_id"),
        "group_size",
        (F.col("rid") == F.col("top.rid")).alias("kept"),
        "text_sha256",
    )
