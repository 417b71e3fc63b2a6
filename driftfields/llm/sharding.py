"""Byte-balanced shards by differencing of the largest spreads.

Equal texts form a group that is never split. A partial partition is a vector of
shard sums; the two with the largest spread (greatest less least sum) are
combined again and again, the one's largest part with the other's smallest.

At scale this runs in levels: groups are dealt by hash to buckets of bounded
size, each bucket is differenced by itself, and the buckets' vectors are
combined in turn by the same rule, a bounded number at a time, until one is
left. Only vectors move up, never rows.

Null text counts as empty (8 bytes). Each row has a slot of its own, repeated
rows too; slots of a shard run from 0 without gaps in the order of a hash
chunk, then doc_id. An empty table gives no rows. Other columns are not read.
"""

from __future__ import annotations

import heapq

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from driftfields.llm.common import saved, shards_for

BUCKET_GROUPS = 20_000
FAN_IN = 256
CHUNK_ROWS = 50_000


def difference(vectors: list[list[int]], shards: int) -> tuple[list[list[tuple[int, int]]], list[int]]:
    """Combine vectors (short ones are filled with zeros) into one.

    Returns for each final part its (vector, position) members, and the sums.
    Members of a part stay a binary tree until the end.
    """
    heap, made = [], {}
    for k, v in enumerate(vectors):
        spread = max(v) - (min(v) if len(v) >= shards else 0)
        heap.append((-spread, k))
    heapq.heapify(heap)

    def parts(k: int) -> list[tuple[int, object]]:
        if k in made:
            return made.pop(k)
        own = [(s, (k, p)) for p, s in enumerate(vectors[k])]
        own += [(0, None)] * (shards - len(own))
        own.sort(key=lambda x: x[0])
        return own

    fresh = len(vectors)
    while len(heap) > 1:
        a, b = parts(heapq.heappop(heap)[1]), parts(heapq.heappop(heap)[1])
        both = [(x + y, [m, n] if m and n else m or n) for (x, m), (y, n) in zip(a, reversed(b))]
        both.sort(key=lambda x: x[0])
        made[fresh] = both
        heapq.heappush(heap, (both[0][0] - both[-1][0], fresh))
        fresh += 1
    final = parts(heap[0][1]) if heap else []
    members = []
    for _, tree in final:
        out, stack = [], [tree]
        while stack:
            x = stack.pop()
            if isinstance(x, list):
                stack += x
            elif x:
                out.append(x)
        members.append(out)
    return members, [s for s, _ in final]


def _local(shards: int):
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["bytes", "grp"], ascending=[False, True]).reset_index(drop=True)
        members, _ = difference([[int(b)] for b in pdf["bytes"]], shards)
        part = [0] * len(pdf)
        for p, own in enumerate(members):
            for k, _ in own:
                part[k] = p
        return pdf.assign(part=pd.Series(part, dtype="int32"))[["bucket", "grp", "bytes", "part"]]

    return run


def _upper(shards: int):
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        wide = pdf.pivot_table(index="bucket", columns="part", values="bytes", aggfunc="sum", fill_value=0).reindex(columns=range(shards), fill_value=0).sort_index()
        members, _ = difference([[int(x) for x in row] for row in wide.to_numpy()], shards)
        rows = [(int(wide.index[k]), q, p) for p, own in enumerate(members) for k, q in own]
        out = pd.DataFrame(rows, columns=["bucket", "part", "new_part"])
        out["upper"] = int(pdf["upper"].iloc[0])
        return out.astype({"bucket": "int32", "part": "int32", "new_part": "int32", "upper": "int32"})

    return run


def balance(groups: DataFrame, shards: int) -> DataFrame:
    """groups(grp, bytes) -> (grp, shard)."""
    buckets = shards_for(groups.count(), BUCKET_GROUPS)
    dealt = groups.withColumn("bucket", F.pmod(F.xxhash64("grp"), F.lit(buckets)).cast("int"))
    local = saved(dealt.groupBy("bucket").applyInPandas(_local(shards), "bucket int, grp binary, bytes long, part int"), "shard-groups")
    mapping = local.select("bucket", "part").distinct().withColumn("shard", F.col("part"))
    now = local.groupBy("bucket", "part").agg(F.sum("bytes").alias("bytes"))
    while buckets > 1:
        up = now.withColumn("upper", (F.col("bucket") / FAN_IN).cast("int"))
        moved = saved(up.groupBy("upper").applyInPandas(_upper(shards), "bucket int, part int, new_part int, upper int"), "shard-level")
        sums = now.join(moved, ["bucket", "part"]).groupBy(F.col("upper").alias("bucket"), F.col("new_part").alias("part")).agg(F.sum("bytes").alias("bytes"))
        step = moved.select(F.col("bucket").alias("at"), F.col("part").alias("shard"), "new_part", "upper")
        # mapping keeps the lowest bucket and part; `at` follows it up the levels
        base = mapping if "at" in mapping.columns else mapping.withColumn("at", F.col("bucket"))
        mapping = base.join(step, ["at", "shard"]).select("bucket", "part", F.col("upper").alias("at"), F.col("new_part").alias("shard"))
        now, buckets = sums, shards_for(buckets, FAN_IN)
    return local.join(mapping.select("bucket", "part", "shard"), ["bucket", "part"]).select("grp", "shard")


def shard(docs: DataFrame, shards: int = 24) -> DataFrame:
    """docs(doc_id, text) -> doc_id, size, text_crc32, law, shard, slot, grown_shard."""
    text = F.coalesce("text", F.lit(""))
    rows = saved(docs.select("doc_id", (F.octet_length(text) + 8).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), F.unhex(F.md5(text.cast("binary"))).alias("grp")), "shard-rows")
    groups = rows.groupBy("grp").agg(F.sum("size").alias("bytes"))
    put = rows.join(balance(groups, shards), "grp")
    chunks = shards_for(rows.count(), CHUNK_ROWS * shards)
    put = saved(put.withColumn("chunk", F.pmod(F.xxhash64("doc_id"), F.lit(chunks)).cast("int")), "shard-put")
    counts = put.groupBy("shard", "chunk").agg(F.count("*").alias("n"))
    before = W.partitionBy("shard").orderBy("chunk").rowsBetween(W.unboundedPreceding, -1)
    offsets = counts.select("shard", "chunk", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("offset"))
    rank = F.row_number().over(W.partitionBy("shard", "chunk").orderBy("doc_id", "grp"))
    return (
        put.withColumn("rank", rank)
        .join(offsets, ["shard", "chunk"])
        .select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", (F.col("offset") + F.col("rank") - 1).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))
    )
