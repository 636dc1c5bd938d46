"""Benchmark decontamination by Wu-Manber search over words.

The alphabet is words, not bytes: a window is a run of ``window`` consecutive words of a benchmark item (an item with
fewer words is one window).  For each window length there is one table set:

* shift table: for each block of two adjacent words, how far the scan may move when the block ends at the current
  position (a block that is in no window allows the longest shift, length - 1);
* suffix buckets: windows by the block that ends them;
* direct comparison of the whole word run confirms each occurrence.

Edge cases: a null or empty text has no words and is clean; null or wordless items yield no window; a null item_id counts
as the empty one; items that share an id are one item; equal ids of documents are not merged; very long texts are scanned
in pieces that overlap by a window; an empty table gives no rows, an empty benchmark no hits.
"""

from __future__ import annotations

import hashlib
import uuid
from collections import defaultdict
from collections.abc import Iterable, Iterator
from itertools import chain, pairwise

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from urank.llm.common import checkpointed, fields, kept_by_worker, map_batches, map_rows, pick, place_of, utf8

WINDOW = 10
#: Bytes of benchmark text that are broadcast and indexed at once; a larger benchmark is searched in several lists.
SHARD_BYTES = 4 << 20
#: Bits of a window's place that say where in its item it begins.
PLACE_BITS = 32
#: Bytes of one document that are held as separate words at once.
PIECE_BYTES = 4 << 20

_KEEP = bytes(range(0x30, 0x3A)) + bytes(range(0x61, 0x7B)) + bytes(range(0x80, 0x100))
#: Every byte that is not part of a word becomes a space; A-Z become a-z.  Bytes over 0x7F belong to non-ASCII letters.
_TABLE = bytes(c + 32 if 0x41 <= c <= 0x5A else c if c in _KEEP else 0x20 for c in range(256))


def words_of(text: str | None) -> list[bytes]:
    """Lower-cased words of a text."""
    return utf8(text).translate(_TABLE).split()


def word_pieces(text: str | None) -> Iterator[list[bytes]]:
    """The words of a text, some megabytes at a time, cut only between words."""
    data = utf8(text).translate(_TABLE)
    at = 0
    while at < len(data):
        end = len(data) if len(data) - at <= PIECE_BYTES else data.find(b" ", at + PIECE_BYTES)
        end = len(data) if end < 0 else end
        yield data[at:end].split()
        at = end


class WindowIndex:
    """Shift tables and suffix buckets over the windows of some benchmark items.

    Windows are places in the items' word lists, and every word is held once, so a window costs about two hundred bytes.
    """

    def __init__(self, items: list[tuple[object, str | None]], window: int = WINDOW):
        known: dict[bytes, bytes] = {}
        by_size: dict[int, list[int]] = defaultdict(list)
        self.ids, self.words = [], []
        for item_id, text in items:
            words = [known.setdefault(w, w) for w in words_of(text)]
            if words:
                by_size[min(window, len(words))].append(len(self.ids))
                self.ids.append("" if item_id is None else str(item_id))
                self.words.append(words)
        self.tables = [(size, *self._tables(size, numbers)) for size, numbers in sorted(by_size.items())]
        self.longest = max(by_size, default=1)

    def _tables(self, size: int, numbers: list[int]) -> tuple:
        if size == 1:  # no room for a block of two: every word is looked up
            single: dict[bytes, list[int]] = defaultdict(list)
            for k in numbers:
                single[self.words[k][0]].append(k << PLACE_BITS)
            return None, dict(single)
        shift: dict[tuple[bytes, bytes], int] = {}
        buckets: dict[tuple[bytes, bytes], list[int]] = defaultdict(list)
        for k in numbers:
            words = self.words[k]
            for at, block in enumerate(pairwise(words)):
                # the block ends a window, or stands before the end of the nearest one that does
                to_end = max(0, size - 2 - at)
                if to_end < shift.get(block, size - 1):
                    shift[block] = to_end
                if at >= size - 2:
                    buckets[block].append(k << PLACE_BITS | at - (size - 2))
        return shift, dict(buckets)

    def _run(self, place: int, size: int) -> tuple[int, list[bytes]]:
        item, at = place >> PLACE_BITS, place & ((1 << PLACE_BITS) - 1)
        return item, self.words[item][at : at + size]

    def occurrences(self, words: list[bytes]) -> Iterator[tuple[int, int, str]]:
        """Start, end (exclusive) and item id of every occurrence of an item's window."""
        n = len(words)
        for size, shift, found in self.tables:
            if shift is None:
                for at, word in enumerate(words):
                    for place in found.get(word, ()):
                        yield at, at + 1, self.ids[place >> PLACE_BITS]
                continue
            jump, at, longest = shift.get, size - 1, size - 1
            while at < n:
                block = (words[at - 1], words[at])
                step = jump(block, longest)
                if step:
                    at += step
                    continue
                start = at - size + 1
                own = words[start : at + 1]
                for place in found[block]:
                    item, run = self._run(place, size)
                    if run == own:
                        yield start, at + 1, self.ids[item]
                at += 1

    def spans(self, text: str | None) -> tuple[int, list[tuple[int, int]], set[str]]:
        """Words, places of occurrences that do not overlap any more, and ids of the items that occur."""
        total, ids, found, carried = 0, set(), set(), []
        for piece in word_pieces(text):
            words, base = carried + piece, total - len(carried)
            for start, end, item in self.occurrences(words):
                found.add((base + start, base + end))
                ids.add(item)
            total += len(piece)
            carried = words[max(0, len(words) - self.longest + 1) :]
        merged: list[tuple[int, int]] = []
        for start, end in sorted(found):
            if merged and start <= merged[-1][1]:
                merged[-1] = (merged[-1][0], max(end, merged[-1][1]))
            else:
                merged.append((start, end))
        return total, merged, ids

    def scan(self, text: str | None) -> tuple[int, int, set[str]]:
        """Words, words inside some occurrence, and ids of the items that occur."""
        total, places, ids = self.spans(text)
        return total, sum(end - start for start, end in places), ids


_built: dict[str, WindowIndex] = {}
kept_by_worker(_built.clear)


def _index(key: str, items: list, window: int) -> WindowIndex:
    """The index of some items; tasks of one worker share it."""
    if key not in _built:
        _built.clear()
        _built[key] = WindowIndex(items, window)
    return _built[key]


def shards(benchmark: DataFrame, window: int) -> Iterator[list[tuple[object, str | None]]]:
    """The benchmark's items in lists of at most ``SHARD_BYTES`` of text; a longer item is cut into parts that overlap by
    a window less one word, which hold its windows, each once.  The driver holds one list at a time.
    """
    held, size = [], 0
    for row in pick(benchmark, "item_id", "text").toLocalIterator():
        parts, bytes_ = [row[1]], len(utf8(row[1]))
        if bytes_ > SHARD_BYTES:
            words = words_of(row[1])
            step = max(window, len(words) * SHARD_BYTES // (2 * bytes_))
            parts = [b" ".join(words[at : at + step + window - 1]).decode("utf-8", "replace") for at in range(0, max(1, len(words) - window + 1), step)]
        for part in parts:
            n = len(utf8(part))
            if held and size + n > SHARD_BYTES:
                yield held
                held, size = [], 0
            held.append((row[0], part))
            size += n
    yield held


def _told(n: int, hit: int, ids: set[str]) -> tuple:
    return n, hit, len(ids), hashlib.sha256(",".join(sorted(ids)).encode()).hexdigest(), hit > 0


def contamination(documents: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """Per document: doc_id, n_words, n_hit, n_items, items_sha256, contaminated."""
    lists = shards(benchmark, window)
    first, second = next(lists), next(lists, None)
    schema = fields(doc_id="long", n_words="long", n_hit="long", n_items="long", items_sha256="string", contaminated="boolean")
    if second is None:
        shared = _shared(documents, first, window)

        def make():
            index = _index(*shared.value)
            return lambda ids, texts: [(i, *_told(*index.scan(t))) for i, t in zip(ids, texts, strict=True)]

        return map_rows(pick(documents, "doc_id", "text"), schema, make)
    merged = _merged(documents, chain([first, second], lists), window)

    def count():
        return lambda ids, d1, d2, texts: [(i, a, b, sum(map(len, word_pieces(t)))) for i, a, b, t in zip(ids, d1, d2, texts, strict=True)]

    rows = map_rows(_digested(documents, "doc_id"), fields(doc_id="long", d1="long", d2="long", n_words="long"), count)
    joined = rows.join(merged, ["d1", "d2"], "left")
    ids = F.coalesce("ids", F.array().cast("array<string>"))
    hit = F.coalesce("n_hit", F.lit(0).cast("long"))
    return joined.select("doc_id", "n_words", hit.alias("n_hit"), F.size(ids).cast("long").alias("n_items"), F.sha2(F.array_join(ids, ","), 256).alias("items_sha256"), (hit > 0).alias("contaminated"))


def _shared(documents: DataFrame, items: list, window: int):
    return documents.sparkSession.sparkContext.broadcast((uuid.uuid4().hex, items, window))


def _digested(documents: DataFrame, *names: str) -> DataFrame:
    """The named columns, two 64-bit digests of the text, and the text."""
    rows = pick(documents, *names, "text")
    text = F.coalesce("text", F.lit(""))
    return rows.select(*names, F.xxhash64(text).alias("d1"), F.xxhash64(F.lit(1), text).alias("d2"), "text")


def _merged(documents: DataFrame, lists: Iterable[list], window: int) -> DataFrame:
    """Per distinct text that has hits: d1, d2, n_hit, ids; the benchmark is searched one list after the other."""
    found = None
    for items in lists:
        shared = _shared(documents, items, window)

        def make(shared=shared):
            index = _index(*shared.value)

            def step(d1, d2, texts):
                out = []
                for a, b, text in zip(d1, d2, texts, strict=True):
                    _, places, ids = index.spans(text)
                    out += [(a, b, start, end, None) for start, end in places] + [(a, b, None, None, i) for i in ids]
                return out

            return step

        made = checkpointed(map_rows(_digested(documents), fields(d1="long", d2="long", start="long", end="long", item="string"), make).distinct())
        found = made if found is None else found.union(made)
    # places of one text in order: each adds what those before it do not cover
    before = Window.partitionBy("d1", "d2").orderBy("start", "end").rowsBetween(Window.unboundedPreceding, -1)
    fresh = F.greatest(F.lit(0), F.col("end") - F.greatest("start", F.coalesce(F.max("end").over(before), F.lit(0))))
    hits = found.where("start is not null").withColumn("fresh", fresh).groupBy("d1", "d2").agg(F.sum("fresh").cast("long").alias("n_hit"))
    ids = found.where("item is not null").groupBy("d1", "d2").agg(F.array_sort(F.collect_set("item")).alias("ids"))
    return hits.join(ids, ["d1", "d2"])


def decontaminated(documents: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """The documents, with all their columns, in which no window of the benchmark occurs."""
    lists, at = shards(benchmark, window), place_of(documents, "text")
    first, second = next(lists), next(lists, None)
    if second is None:
        shared = _shared(documents, first, window)

        def make():
            index = _index(*shared.value)
            return lambda batch: batch.filter(pa.array([not index.spans(t)[1] for t in batch.column(at).to_pylist()], type=pa.bool_()))

        return map_batches(documents, make)
    merged = _merged(documents, chain([first, second], lists), window).select(F.col("d1").alias("e1"), F.col("d2").alias("e2"))
    names = documents.columns
    own = documents.toDF(*(f"c{k}_" for k in range(len(names))))
    text = F.coalesce(f"c{at}_", F.lit(""))
    left = own.join(merged, (F.xxhash64(text) == F.col("e1")) & (F.xxhash64(F.lit(1), text) == F.col("e2")), "left_anti")
    return left.select(*(F.col(f"c{k}_").alias(n) for k, n in enumerate(names)))
