"""Packing of token sequences by swap-based local search.

Each document's ids (with an end id) are cut into pieces of at most ``capacity`` tokens only where a document is longer.
Full pieces are sequences of their own.  The others are dealt by a hash into blocks of bounded size.  A block's pieces are
laid into bins in turn, and a local search runs over the underfull bins: moving a piece into another bin's gap, exchanging
one piece for one, and two for one, each step raising the sum of squared fills, until bins empty and no step is left.
The pieces of bins that are still underfull are dealt anew, again and again, into fewer and fewer blocks, so the number of
partly filled sequences does not depend on the number of blocks.

Edge cases: a null or empty text is the end id alone; repeated rows are packed each; a piece longer than the capacity
cannot arise; an empty table packs into no sequence.
"""

from __future__ import annotations

import zlib
from collections import defaultdict
from collections.abc import Iterator
from heapq import heapify, heappop
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from urank.llm.common import checkpointed, fields, map_rows, pick
from urank.llm.tokens import tokenizer_path, word_encoder

CAPACITY = 4096
END_ID = 1
#: Pieces packed together, on average.
BLOCK_PIECES = 16_384

PIECES = fields(doc_id="long", piece="int", start="long", length="long", ids_crc32="long")


def pieces(documents: DataFrame, model: str = "word_bpe_49k.json", capacity: int = CAPACITY) -> DataFrame:
    """Per piece: doc_id, piece, start, length, ids_crc32."""

    def make():
        encoder = word_encoder(tokenizer_path(model))
        wide = 4 * capacity

        def cut(doc_id, ids) -> Iterator[tuple]:
            held, at = b"", 0
            for made in ids:
                held += made
                whole = (len(held) - 1) // wide * wide if held else 0
                for k in range(0, whole, wide):
                    yield doc_id, at, at * capacity, capacity, zlib.crc32(held[k : k + wide])
                    at += 1
                held = held[whole:]
            held += END_ID.to_bytes(4, "little")
            for k in range(0, len(held), wide):
                part = held[k : k + wide]
                yield doc_id, at, at * capacity, len(part) // 4, zlib.crc32(part)
                at += 1

        return lambda ids, texts: [row for i, made in zip(ids, encoder.encode_many(texts), strict=True) for row in cut(i, made)]

    return map_rows(pick(documents, "doc_id", "text"), PIECES, make)


def in_turn(lengths: list[int], capacity: int = CAPACITY) -> list[list[int]]:
    """The first bins: items in the order given, a new bin when one does not fit.  The search improves on these."""
    bins, left = [], 0
    for i, n in enumerate(lengths):
        if n > left or not bins:
            bins.append([])
            left = capacity
        bins[-1].append(i)
        left -= n
    return bins


class Search:
    """Local search over the underfull bins of a block.

    A step takes tokens out of a bin (the giver) into one that is at least as full (the taker): a move, an exchange of one
    for one, or of two for one.  Each raises the sum of squared fills.  Givers come least filled first, so they empty.
    Steps that fill a taker to the brim are looked up by the length that would do so; if there is none, the step that moves
    most tokens is found over all items of all takers.  Every giver goes on until it is empty or has no step.  The search ends
    when the fewest bins possible are left, or when a pass over all givers neither empties a bin nor takes anything more out
    of the poorest.
    """

    def __init__(self, bins: list[list[int]], lengths: list[int], capacity: int = CAPACITY):
        self.bins, self.lengths, self.capacity = bins, lengths, capacity
        self.fill = [sum(lengths[i] for i in b) for b in bins]
        self.version = [0] * len(bins)
        self.brim: dict[int, list[tuple[int, int, int]]] = defaultdict(list)
        self.alive = sum(f > 0 for f in self.fill)
        self.fewest = fewest_bins(lengths, capacity)
        # the same as arrays: fills, and a place for each item and each bin
        self.now = np.array(self.fill, dtype=np.int64)
        self.place = np.concatenate([np.zeros(len(lengths), dtype=np.int64), np.arange(len(bins))])
        self.leaves = np.array([*lengths, *(0 for _ in bins)], dtype=np.int64)
        for b, items in enumerate(bins):
            self.place[items] = b
        for b in range(len(bins)):
            self._note(b)

    def _note(self, b: int) -> None:
        """Enter a bin under the lengths that would fill it: its gap, or its gap and an item that leaves."""
        gap = self.capacity - self.fill[b]
        if not gap or not self.fill[b]:
            return
        self.brim[gap].append((b, self.version[b], -1))
        for j in self.bins[b]:
            self.brim[gap + self.lengths[j]].append((b, self.version[b], j))

    def _filled(self, giver: int, n: int) -> tuple[int, int] | None:
        """A taker and the item that leaves it (or -1) for which ``n`` tokens fill it."""
        found = self.brim.get(n)
        while found:
            b, version, j = found[-1]
            if self.version[b] != version:
                found.pop()  # the bin has changed since
            elif b != giver and self.fill[b] >= self.fill[giver]:
                return b, j
            else:
                return next(((b, j) for b, v, j in reversed(found) if self.version[b] == v and b != giver and self.fill[b] >= self.fill[giver]), None)
        return None

    def _apply(self, giver: int, out: tuple[int, ...], taker: int, back: int) -> None:
        for i in out:
            self.bins[giver].remove(i)
        if back >= 0:
            self.bins[taker].remove(back)
            self.bins[giver].append(back)
        self.bins[taker].extend(out)
        moved = sum(self.lengths[i] for i in out) - (self.lengths[back] if back >= 0 else 0)
        self.fill[giver] -= moved
        self.fill[taker] += moved
        self.alive -= self.fill[giver] == 0
        self.place[list(out)] = taker
        if back >= 0:
            self.place[back] = giver
        for b in (giver, taker):
            self.now[b] = self.fill[b]
            self.version[b] += 1
            self._note(b)

    def _to_the_brim(self, giver: int) -> bool:
        own = sorted(self.bins[giver], key=lambda i: -self.lengths[i])
        n = self.lengths
        for i in own:
            if (at := self._filled(giver, n[i])) is not None:
                self._apply(giver, (i,), *at)
                return True
        sums = {n[x] + n[y]: (x, y) for x, y in combinations(own, 2) if n[x] + n[y] <= 2 * self.capacity}
        for total, two in sums.items():
            if total in self.brim and (at := self._filled(giver, total)) is not None:
                self._apply(giver, two, *at)
                return True
        return False

    def _most(self, giver: int) -> bool:
        """The step that moves most tokens into any taker: the last item of a bin's row stands for a plain move."""
        n, own = self.lengths, self.bins[giver]
        offers = {n[i]: (i,) for i in own} | {n[x] + n[y]: (x, y) for x, y in combinations(own, 2)}
        totals = np.array(sorted(offers))
        free = np.where((self.now >= self.fill[giver]) & (self.now > 0), self.capacity - self.now, 0)
        free[giver] = 0
        gap = free[self.place]
        # for each place the greatest offer that still fits; nothing fits where nothing is free
        at = np.searchsorted(totals, self.leaves + gap, side="right") - 1
        gain = np.where((at >= 0) & (gap > 0), totals[np.maximum(at, 0)] - self.leaves, 0)
        best = int(gain.argmax())
        if gain[best] <= 0:
            return False
        self._apply(giver, offers[int(totals[at[best]])], int(self.place[best]), best if best < len(n) else -1)
        return True

    def run(self) -> list[list[int]]:
        """The bins that are left."""
        before = None
        while self.alive > self.fewest and (now := (self.alive, min(f for f in self.fill if f))) != before:
            before = now
            queue = [(f, b) for b, f in enumerate(self.fill) if 0 < f < self.capacity]
            heapify(queue)
            while queue and self.alive > self.fewest:
                f, giver = heappop(queue)
                if f == self.fill[giver] < self.capacity:  # else it has taken something since
                    while 0 < self.fill[giver] and (self._to_the_brim(giver) or self._most(giver)):
                        pass
        return [b for b in self.bins if b]


def fewest_bins(lengths: list[int], capacity: int) -> int:
    """A bound that no packing can beat: by tokens, and by items that can't share a bin."""
    n = np.sort(np.array(lengths, dtype=np.int64))
    if not len(n):
        return 0
    sums = np.concatenate([[0], np.cumsum(n)])
    half = np.searchsorted(n, capacity // 2, side="right")
    most = -(-int(sums[-1]) // capacity)
    for k in np.unique(n[:half]).tolist():  # items under k are left out; those over capacity - k are alone then
        low, high = np.searchsorted(n, k), np.searchsorted(n, capacity - k, side="right")
        room = (high - half) * capacity - (sums[high] - sums[half])
        most = max(most, len(n) - half + max(0, -int((room - (sums[half] - sums[low])) // capacity)))
    return max(most, len(n) - int(half))


def pack_block(lengths: list[int], capacity: int = CAPACITY) -> list[list[int]]:
    """Bins of item numbers for one block."""
    return Search(in_turn(lengths, capacity), lengths, capacity).run()


_PACKED = fields(doc_id="long", piece="int", start="long", length="long", ids_crc32="long", sequence_id="long", offset="long", free="long")


def _pack_groups(parts: DataFrame, capacity: int, base: int) -> DataFrame:
    """Pack the rows of each block_ on its own; sequence ids are base + block * 2^24 + bin."""
    schema = pa.schema([pa.field(f.name, pa.int32() if f.name == "piece" else pa.int64()) for f in _PACKED])

    def run(table: pa.Table) -> pa.Table:
        # long and short ones mixed: from there the search ends nearer to the fewest bins than from falling lengths
        table = table.sort_by([("ids_crc32", "ascending"), ("length", "descending"), ("doc_id", "ascending"), ("piece", "ascending")])
        n = table["length"].to_pylist()
        bins = pack_block(n, capacity)
        block = table["block_"][0].as_py()
        order = np.array([i for b in bins for i in b], dtype=np.int64)
        number, offset, free = [], [], []
        for k, b in enumerate(bins):
            at = 0
            for i in b:
                number.append(base + (block << 24) + k)
                offset.append(at)
                at += n[i]
            free += [capacity - at] * len(b)
        made = table.drop_columns(["block_"]).take(pa.array(order))
        for name, values in (("sequence_id", number), ("offset", offset), ("free", free)):
            made = made.append_column(name, pa.array(values, type=pa.int64()))
        return made.select(schema.names).cast(schema)

    return parts.groupBy("block_").applyInArrow(run, _PACKED)


def _dealt(parts: DataFrame, blocks: int, turn: int) -> DataFrame:
    key = F.xxhash64(F.lit(turn), "doc_id", "piece", "ids_crc32", F.monotonically_increasing_id())
    return parts.withColumn("block_", F.pmod(key, F.lit(blocks)).cast("long"))


def pack(documents: DataFrame, model: str = "word_bpe_49k.json", capacity: int = CAPACITY) -> DataFrame:
    """Per piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset."""
    parts = checkpointed(pieces(documents, model, capacity))
    out = ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]
    done = parts.where(F.col("length") == capacity).withColumn("sequence_id", -1 - F.monotonically_increasing_id()).withColumn("offset", F.lit(0).cast("long")).select(*out)
    left, n, turn = parts.where(F.col("length") < capacity), None, 0
    while True:
        before, n = n, left.count()
        blocks = 1 + n // BLOCK_PIECES
        made = checkpointed(_pack_groups(_dealt(left, blocks, turn), capacity, turn << 56))
        if blocks == 1 or before == n:  # one block holds all that was left, or another deal would bring nothing
            return done.union(made.select(*out))
        done = done.union(made.where("free = 0").select(*out))
        left, turn = made.where("free > 0").select(*PIECES.names), turn + 1


def packing_report(packed: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """n_pieces, n_tokens, n_sequences, fewest (no packing can have fewer) and the mean fill of a packing."""
    by = packed.groupBy("sequence_id").agg(F.sum("length").alias("fill"), F.count("*").alias("n"))
    fewest = F.ceil(F.sum("fill") / capacity).cast("long")
    return by.agg(F.sum("n").alias("n_pieces"), F.sum("fill").alias("n_tokens"), F.count("*").alias("n_sequences"), fewest.alias("fewest"), (F.sum("fill") / (F.count("*") * capacity)).alias("mean_fill"))
