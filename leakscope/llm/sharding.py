"""Operator 5, sharding by a hierarchical weighted hash tree (DataFrame functions only).

Each row descends region, rack and shard.  At every node it draws, for each child, ``ln(u)/weight``
with u in (0, 1] taken from a hash of the row's key and the child's name, and follows the largest
draw.  A child's draw depends on nothing but the key, its own name and its own weight, so when a
weight grows only rows whose new draw of that child wins move, and they move into its subtree; all
other subtrees keep their rows.  A shard that is added as a branch of its own therefore takes rows
only into itself.

Defined results: a null key is hashed as a fixed word of its own; a null text counts as empty
(size 1, checksum 0); repeated rows share a shard and get different slots; an empty table gives no
row; other columns do not matter.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from leakscope.llm.base import free, held_apart, table


@dataclass(frozen=True)
class Shard:
    region: str
    rack: str
    shard: int
    weight: float = 1.0


def layout(shards: int = 8, regions: int = 2, racks: int = 2) -> list[Shard]:
    """Shards 0.. dealt over regions and racks in contiguous runs, all of weight 1."""
    per_rack = max(1, shards // (regions * racks))
    out = []
    for s in range(shards):
        rack = min(s // per_rack, regions * racks - 1)
        out.append(Shard(f"r{rack // racks}", f"r{rack // racks}.k{rack % racks}", s))
    return out


def grown(tree: list[Shard], weight: float = 1.0) -> list[Shard]:
    """One shard more, as a branch of its own below the root."""
    n = max(s.shard for s in tree) + 1
    return [*tree, Shard(f"x{n}", f"x{n}.k0", n, weight)]


def edges(tree: list[Shard]) -> list[tuple[int, str, str, float]]:
    """(level, parent, child, weight) with the weights of shards summed upwards."""
    found: dict[tuple[int, str, str], float] = {}
    for s in tree:
        for level, parent, child in ((1, "root", s.region), (2, s.region, s.rack), (3, s.rack, f"s{s.shard}")):
            found[level, parent, child] = found.get((level, parent, child), 0.0) + s.weight
    return [(*k, w) for k, w in sorted(found.items()) if w > 0]


def _uniform(key: Column, child: Column) -> Column:
    """52 bits of a portable hash as a number in (0, 1]."""
    bits = F.conv(F.substring(F.md5(F.concat_ws("/", key, child)), 1, 13), 16, 10)
    return (bits.cast("double") + 1.0) / float(1 << 52)


def place(key: Column, tree: list[Shard]) -> Column:
    """The shard of a key: three weighted draws."""
    at: Column = F.lit("root")
    for level in (1, 2, 3):
        kids: dict[str, list[tuple[str, float]]] = {}
        for lv, parent, child, w in edges(tree):
            if lv == level:
                kids.setdefault(parent, []).append((child, w))
        pairs = []
        for parent, below in kids.items():
            pairs += [F.lit(parent), F.array(*[F.struct(F.lit(c).alias("c"), F.lit(w).alias("w")) for c, w in below])]
        draws = F.transform(
            F.element_at(F.create_map(*pairs), at),
            lambda x: F.struct((F.ln(_uniform(key, x["c"])) / x["w"]).alias("d"), x["c"].alias("c")),
        )
        at = F.array_max(draws)["c"]
    return F.substring(at, 2, 12).cast("int")


ADDED = ("_size", "_crc", "_shard", "_slot", "_grown_shard")


def shard(
    df: DataFrame, key: str = "doc_id", text: str | None = "text", tree: list[Shard] | None = None, buckets: int = 4096, size: str = "", crc: str = ""
) -> DataFrame:
    """`df` with `_size`, `_crc`, `_shard`, `_slot` and `_grown_shard` (with one more `_` before a name
    that `df` has).

    Sizes and checksums come from `text`, or from columns `size` (in bytes) and `crc` where it is None.
    Slots are numbered without one task per shard: rows are counted by shard and hash bucket, the
    bucket counts are summed up (shards x `buckets` rows at most), and rows are numbered within
    their bucket only.
    """
    tree = tree or layout()
    bits = (buckets - 1).bit_length()
    if 1 << bits != buckets or bits > 24:
        raise ValueError("buckets must be a power of two up to 2^24")
    df, held = held_apart(df)
    named = F.coalesce(F.col(held[key]).cast("string"), F.lit("null"))
    body = F.coalesce(F.col(held[text]), F.lit("")) if text else None
    rows = df.withColumns(
        {
            "_size": ((F.col(held[size]) if body is None else F.octet_length(body)) + F.lit(1)).cast("long"),
            "_crc": F.col(held[crc]) if body is None else F.crc32(body),
            "_bucket": F.shiftright(F.conv(F.substring(F.md5(named), 1, 6), 16, 10).cast("int"), 24 - bits),
            "_shard": place(named, tree),
            "_grown_shard": place(named, grown(tree)),
        }
    )
    before = Window.partitionBy("_shard").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    firsts = (
        rows.groupBy("_shard", "_bucket").agg(F.count("*").alias("_n"))
        .select("_shard", "_bucket", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_first"))
    )
    inside = Window.partitionBy("_shard", "_bucket").orderBy(F.col(held[key]).asc_nulls_first(), "_crc", "_size")
    return (
        rows.withColumn("_rank", F.row_number().over(inside)).join(firsts, ["_shard", "_bucket"])
        .withColumn("_slot", (F.col("_first") + F.col("_rank") - 1).cast("long"))
        .select(*[F.col(k).alias(c) for c, k in held.items()], *[F.col(c).alias(free(c, list(held))) for c in ADDED])
    )


def op5_hash_tree_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents over shards 0 to 7 under the law `key`."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    named = F.coalesce(F.col("text"), F.lit(""))
    slim = docs.select("doc_id", (F.octet_length(named)).alias("bytes"), F.crc32(named).alias("crc"))
    return shard_digest(slim)


def shard_digest(slim: DataFrame, tree: list[Shard] | None = None) -> DataFrame:
    """The same placement from (doc_id, bytes, crc) alone, so that no text is shuffled."""
    placed = shard(slim, text=None, tree=tree, size="bytes", crc="crc")
    return placed.select(
        "doc_id",
        F.col("_size").alias("size"),
        F.col("_crc").cast("long").alias("text_crc32"),
        F.lit("key").alias("law"),
        F.col("_shard").alias("shard"),
        F.col("_slot").alias("slot"),
        F.col("_grown_shard").alias("grown_shard"),
    )


def _levels_sql(tree: list[Shard], prefix: str) -> str:
    values = ", ".join(f"({lv}, '{p}', '{c}', CAST({w} AS DOUBLE))" for lv, p, c, w in edges(tree))
    sql = f"{prefix}_tree(lv, parent, child, w) AS (VALUES {values}), {prefix}0 AS (SELECT DISTINCT k, 'root' AS node FROM keyed)"
    for lv in (1, 2, 3):
        sql += (
            f", {prefix}{lv} AS (SELECT k, arg_max(child, (ln((CAST(('0x' || substr(md5(k || '/' || child), 1, 13)) AS BIGINT)"
            f" + 1.0) / 4503599627370496.0) / w)) AS node FROM {prefix}{lv - 1} JOIN {prefix}_tree ON lv = {lv} AND parent = node GROUP BY k)"
        )
    return sql


#: Checksums are computed from the generator polynomial of the usual CRC-32, reflected.
OP5_SQL = f"""
WITH crc_table AS (
  SELECT list_transform(range(256), lambda i: list_reduce([CAST(i AS BIGINT), 0, 0, 0, 0, 0, 0, 0, 0],
    lambda c, z: CASE WHEN c % 2 = 1 THEN xor(c >> 1, 3988292384) ELSE c >> 1 END)) AS t),
keyed AS (SELECT doc_id, coalesce(CAST(doc_id AS VARCHAR), 'null') AS k, coalesce(text, '') AS body FROM documents),
hashed AS (SELECT doc_id, k, body, octet_length(encode(body)) AS n, hex(encode(body)) AS h FROM keyed),
summed AS (SELECT doc_id, k, n + 1 AS size, xor(4294967295, list_reduce(list_prepend(CAST(4294967295 AS BIGINT),
    list_transform(range(n), lambda i: CAST(('0x' || substr(h, 2 * i + 1, 2)) AS BIGINT))),
    lambda c, b: xor(c >> 8, t[CAST(xor(c, b) & 255 AS BIGINT) + 1]))) AS crc FROM hashed, crc_table),
{_levels_sql(layout(), "a")},
{_levels_sql(grown(layout()), "b")}
SELECT doc_id, CAST(size AS BIGINT) AS size, CAST(crc AS BIGINT) AS text_crc32, 'key' AS law,
  CAST(substr(a3.node, 2) AS INTEGER) AS shard,
  row_number() OVER (PARTITION BY a3.node ORDER BY CAST(('0x' || substr(md5(summed.k), 1, 3)) AS INTEGER), doc_id NULLS FIRST, crc, size) - 1 AS slot,
  CAST(substr(b3.node, 2) AS INTEGER) AS grown_shard
FROM summed JOIN a3 ON a3.k = summed.k JOIN b3 ON b3.k = summed.k
"""
