"""SimHash near-duplicates by multi-index hashing.

Fingerprint: bit-wise majority of the XXH64 hashes (seed 42) of a text's word shingles, repeats included.

Search: a fingerprint is cut into ``segments`` parts, and there is a table for each part, keyed by that part's bits.  Of
two fingerprints within ``distance`` bits one part at least differs in distance // segments bits or fewer, so every
fingerprint enumerates the Hamming ball of that radius around each of its parts, looks the values up in the part's table
and verifies the whole distance of what it meets (parts are all that a table's key says, so most of a bucket's members
may fail).

A bucket that holds over ``CROWD`` distinct fingerprints is not looked up.  A pair that is missed for that reason has both
ends in crowded buckets, since each end looks up the other's.  Such fingerprints are linked exactly another way: by whole
fingerprints half-way between two.  Only fingerprints within half the distance of a key enumerate it, so a key holds few
members however large a group of near copies is, and a star inside the key connects all of them.

Edge cases: a null, empty or wordless text has fingerprint zero and is linked like any other; a text of fewer words
than a shingle is one shingle; rows with equal ids or texts share a fingerprint; a null doc_id gets the component of its
group; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from itertools import combinations

import numpy as np
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from urank.llm import similar
from urank.llm.common import checkpointed, fields, forget_tables, map_rows, pick, release, utf8
from urank.llm.components import components

SHINGLE = 3
SEED = 42
DISTANCE, SEGMENTS = 2, 2
#: Words that are held as separate objects at once.
PIECE_WORDS_BYTES = 4 << 20
#: Distinct fingerprints of a bucket that is looked up.
CROWD = 64


def _digests(text: str | None, shingle: int, seed: int) -> Iterator[bytes]:
    """The 8-byte hashes of a text's shingles, some megabytes of text at a time."""
    data, at, tail, any_run = utf8(text).lower(), 0, [], False
    digest = xxhash.xxh64_digest
    while at < len(data):
        end = len(data)
        if end - at > PIECE_WORDS_BYTES:
            end = at + PIECE_WORDS_BYTES
            while end < len(data) and data[end] != 32 and not 9 <= data[end] <= 13:
                end += 1
        words = tail + data[at:end].split()
        at = end
        if len(words) < shingle:
            tail = words
            continue
        tail, any_run = words[len(words) - shingle + 1 :], True
        runs = map(b" ".join, zip(*(words[k:] for k in range(shingle)), strict=False))
        yield b"".join([digest(run, seed) for run in runs])
    if not any_run and tail:  # never as long as a shingle
        yield digest(b" ".join(tail), seed)


def fingerprint(text: str | None, shingle: int = SHINGLE, seed: int = SEED) -> int:
    """The signed 64-bit fingerprint of a text."""
    counts, n = np.zeros(64, dtype=np.int64), 0
    for made in _digests(text, shingle, seed):
        bits = np.unpackbits(np.frombuffer(made, dtype=np.uint8)).reshape(-1, 64)
        counts += bits.sum(axis=0, dtype=np.int64)
        n += len(bits)
    return int.from_bytes(np.packbits(2 * counts > n).tobytes(), "big", signed=True)


def fingerprints(documents: DataFrame, shingle: int = SHINGLE, seed: int = SEED) -> DataFrame:
    """Per document: doc_id, fp (signed long)."""

    def make():
        forget_tables()
        return lambda ids, texts: [(i, fingerprint(t, shingle, seed)) for i, t in zip(ids, texts, strict=True)]

    return map_rows(pick(documents, "doc_id", "text"), fields(doc_id="long", fp="long"), make)


def ball(width: int, radius: int) -> list[int]:
    """All patterns of ``width`` bits with at most ``radius`` set, as signed 64-bit numbers."""
    masks = [sum(1 << b for b in bits) for k in range(radius + 1) for bits in combinations(range(width), k)]
    return [m - (1 << 64) if m >> 63 else m for m in masks]


def segment_values(fp: Column, segments: int, radius: int) -> Column:
    """Table keys (value and part in one number) of every value within ``radius`` bits of the fingerprint's parts."""
    edges = [64 * k // segments for k in range(segments + 1)]
    parts = []
    for k, (low, high) in enumerate(zip(edges, edges[1:], strict=False)):
        value = F.shiftrightunsigned(fp, low).bitwiseAND(F.lit((1 << (high - low)) - 1))
        parts.append(F.transform(F.array(*(F.lit(m).cast("long") for m in ball(high - low, radius))), _keyed(value, k)))
    return F.concat(*parts)


def _keyed(value: Column, part: int):
    return lambda mask: F.shiftleft(value.bitwiseXOR(mask), 6).bitwiseOR(F.lit(part).cast("long"))


def links(distinct_fps: DataFrame, segments: int = SEGMENTS, distance: int = DISTANCE) -> DataFrame:
    """Links (a, b) among distinct fingerprints (column fp) that connect all pairs within ``distance`` bits."""
    if not 2 <= segments <= 64:
        raise ValueError("a fingerprint has 2 to 64 segments")
    table = distinct_fps.select("fp", F.explode(segment_values(F.col("fp"), segments, 0)).alias("key"))
    asked = distinct_fps.select(F.col("fp").alias("p"), F.explode(segment_values(F.col("fp"), segments, distance // segments)).alias("key"))
    crowded = checkpointed(table.groupBy("key").agg(F.count("*").alias("n")).where(F.col("n") > CROWD).select("key"))
    any_crowd = not crowded.isEmpty()
    met = asked.join(table.join(crowded, "key", "left_anti") if any_crowd else table, "key")
    found = met.where((F.col("p") != F.col("fp")) & (F.bit_count(F.col("p").bitwiseXOR(F.col("fp"))) <= distance))
    found = found.select(F.least("p", "fp").alias("a"), F.greatest("p", "fp").alias("b"))
    if any_crowd:
        found = found.union(half_way_links(table.join(crowded, "key", "left_semi").select("fp").distinct(), distance))
    return found.distinct()


def half_way_links(distinct_fps: DataFrame, distance: int = DISTANCE) -> DataFrame:
    """Star links (a, b) among fingerprints by whole keys half-way between two: exact, with few members to a key."""
    near = distance // 2
    around = ball(64, distance - near)
    one = lambda m: F.struct(F.col("fp").bitwiseXOR(m).alias("key"), (F.bit_count(m) <= near).alias("near"))
    keyed = distinct_fps.select("fp", F.inline(F.transform(F.array(*(F.lit(m).cast("long") for m in around)), one)))
    bucket = Window.partitionBy("key")
    met = keyed.withColumn("low", F.min(F.when(F.col("near"), F.col("fp"))).over(bucket)).where("low <> fp")
    met = met.where(F.bit_count(F.col("fp").bitwiseXOR(F.col("low"))) <= distance)
    return met.select(F.least("low", "fp").alias("a"), F.greatest("low", "fp").alias("b"))


def near_duplicates(documents: DataFrame, segments: int = SEGMENTS, distance: int = DISTANCE, shingle: int = SHINGLE) -> DataFrame:
    """Per document: doc_id, fingerprint (16 hex digits), component_id (smallest doc_id reachable)."""
    by_doc = checkpointed(fingerprints(documents, shingle))
    lowest = by_doc.groupBy("fp").agg(F.min("doc_id").alias("low_id"))
    found = checkpointed(links(checkpointed(lowest.select("fp")), segments, distance))
    roots = components(found).toDF("fp", "root")
    release(found)
    labelled = lowest.join(roots, "fp", "left").select("fp", "low_id", F.coalesce("root", "fp").alias("root"))
    per_root = labelled.groupBy("root").agg(F.min("low_id").alias("component_id"))
    of_fp = labelled.join(per_root, "root").select("fp", "component_id")
    return by_doc.join(of_fp, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def text_links(texts: DataFrame, segments: int = SEGMENTS, distance: int = DISTANCE, shingle: int = SHINGLE) -> DataFrame:
    """Links (a, b), stored, among texts (node, text) that connect those whose fingerprints are within ``distance`` bits."""
    by_node = checkpointed(fingerprints(texts.select(F.col("node").alias("doc_id"), "text"), shingle).toDF("node", "fp").groupBy("node").agg(F.min("fp").alias("fp")))
    lowest = checkpointed(by_node.groupBy("fp").agg(F.min("node").alias("low")))
    found = checkpointed(links(lowest.select("fp"), segments, distance))
    equal = by_node.join(lowest, "fp").where("low <> node").select(F.col("low").alias("a"), F.col("node").alias("b"))
    a, b = lowest.toDF("a", "low_a"), lowest.toDF("b", "low_b")
    near = found.join(a, "a").join(b, "b").select(F.least("low_a", "low_b").alias("a"), F.greatest("low_a", "low_b").alias("b"))
    out = checkpointed(equal.union(near))
    release(by_node, lowest, found)
    return out


def one_of_each_group(documents: DataFrame, segments: int = SEGMENTS, distance: int = DISTANCE) -> DataFrame:
    """The documents, with their own columns, of which one of each group of near copies is left.

    The search's links are checked on whole texts, and near copies whose fingerprints lie farther apart are added exactly
    (``similar``), so neither a chance agreement of fingerprints nor their distance decides.
    """
    return similar.one_of_each_group(documents, search=lambda texts: text_links(texts, segments, distance))


def brute_force(rows: list[tuple[int, str | None]], distance: int = DISTANCE, shingle: int = SHINGLE) -> dict[int, tuple[str, int]]:
    """Reference on small inputs: every pair is compared."""
    fps = [fingerprint(t, shingle) for _, t in rows]
    group = list(range(len(rows)))

    def top(i: int) -> int:
        return i if group[i] == i else top(group[i])

    for i in range(len(rows)):
        for j in range(i):
            if ((fps[i] ^ fps[j]) & (2**64 - 1)).bit_count() <= distance:
                group[top(i)] = top(j)
    low = reduce(lambda d, i: d | {top(i): min(d.get(top(i), rows[i][0]), rows[i][0])}, range(len(rows)), {})
    return {rows[i][0]: (f"{fps[i] & (2**64 - 1):016x}", low[top(i)]) for i in range(len(rows))}
