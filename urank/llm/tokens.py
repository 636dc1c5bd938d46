"""Token counts, and token ids, by public tokenizer files.

Texts go to a tokenizer library in batches inside Arrow functions; only lengths (or checksums) come back.  Long texts are
split at boundaries that no token crosses - a space before a word for the piece model, white space for the word model -
and because the parts then recur, each distinct part is encoded once and its result kept in a bounded table.  Batches are
closed by their bytes, not their rows.

Where a boundary is not safe (a special token's string, a literal word mark, a vocabulary whose pieces span words) the
whole text goes to the library.

Edge cases: a null text is empty; an empty text has no tokens; very long texts are read some megabytes at a time, but a
text without a single space between two other characters is one piece; repeated rows are counted alike; an empty table
gives no rows.
"""

from __future__ import annotations

import os
import re
from collections.abc import Iterable, Iterator
from functools import lru_cache

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from urank.llm.common import fields, kept_by_worker, map_rows, pick, utf8

#: Parts whose results a task keeps, the longest part that it keeps, and the bytes in a batch.
TABLE_SIZE, LONGEST_PART, BATCH_BYTES = 500_000, 64, 1 << 20
MAX_TOKENS = 4096
MARK = "▁"


def tokenizer_path(name: str) -> str:
    """Place of a public tokenizer file on the machine that runs this."""
    from urank import _tokenizer_assets

    return _tokenizer_assets.path(name)


def text_pieces(text: str, size: int = BATCH_BYTES) -> Iterator[str]:
    """Cut at a single space between two other characters; that space is dropped."""
    at = 0
    while len(text) - at > size:
        cut = at + size
        while True:
            cut = text.find(" ", cut)
            if cut < 0 or cut + 1 >= len(text) or (text[cut - 1] != " " and text[cut + 1] != " "):
                break
            cut += 1
        if cut < 0 or cut + 1 >= len(text):
            break
        yield text[at:cut]
        at = cut + 1
    yield text[at:]


class PartTable(dict):
    """Results by part, emptied when full."""

    def fill(self, parts: set[str], encode) -> dict:
        """A table that holds a result for each of the parts."""
        missing = [p for p in parts if p not in self]
        if missing and len(self) + len(missing) > TABLE_SIZE:
            self.clear()
            missing = list(parts)
        if missing:
            self.update(zip(missing, encode(missing), strict=True))
        return self

    def forget_long(self, parts: set[str]) -> None:
        for part in [p for p in parts if len(p) > LONGEST_PART]:
            self.pop(part, None)


class PieceCounter:
    """Counts tokens of a sentencepiece model."""

    def __init__(self, path: str):
        import sentencepiece
        from sentencepiece import sentencepiece_model_pb2

        self.lib = sentencepiece.SentencePieceProcessor(model_file=path)
        spec = sentencepiece_model_pb2.ModelProto()
        spec.ParseFromString(self.lib.serialized_model_proto())
        norm = spec.normalizer_spec
        inner = any(MARK in p.piece[1:] and p.piece.strip(MARK) for p in spec.pieces)
        plain = all(p.type in (1, 2, 3, 6) for p in spec.pieces)  # no user-defined strings
        self.splits = plain and not inner and norm.name == "identity" and norm.add_dummy_prefix and not norm.remove_extra_whitespaces
        self.table = PartTable()

    def _encode(self, parts: list[str]) -> list[int]:
        return [len(ids) for ids in self.lib.encode(parts, num_threads=1)]

    def _parts(self, text: str) -> list[str]:
        """Words with the spaces before them but one; spaces at the end stay with the last word."""
        if "  " not in text and text[0] != " " and text[-1] != " ":
            return text.split(" ")
        body = text.rstrip(" ")
        if not body:
            return [text]
        parts = re.findall(r" ( *[^ ]+)", " " + body)
        parts[-1] += " " * (len(text) - len(body))
        return parts

    def counts(self, texts: list[str | None]) -> list[int]:
        """Tokens of each text."""
        totals, waiting, held = [0] * len(texts), [], 0
        for i, text in enumerate(texts):
            if not text:
                continue
            if not self.splits or MARK in text:
                totals[i] = self._encode([text])[0]
                continue
            for piece in text_pieces(text):
                waiting.append((i, self._parts(piece)))
                held += len(piece) if piece.isascii() else len(utf8(piece))
                if held >= BATCH_BYTES:
                    self._add(waiting, totals)
                    waiting, held = [], 0
        self._add(waiting, totals)
        return totals

    def _add(self, waiting: list, totals: list[int]) -> None:
        parts = set().union(*(p for _, p in waiting))
        get = self.table.fill(parts, self._encode).__getitem__
        for i, own in waiting:
            totals[i] += sum(map(get, own))
        self.table.forget_long(parts)


class WordEncoder:
    """Ids of a word-level BPE of the tokenizers library, as little-endian unsigned 32-bit bytes."""

    SPACES = str.maketrans("\n\t\r", "   ")
    APART = "\x01"
    #: Without the apostrophe, which may begin a token of its own.
    PUNCTUATION = "!\"#$%&()*+,-./:;<=>?@[\\]^_`{|}~"

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        import json

        import numpy as np
        from tokenizers import Tokenizer

        self.np, self.lib = np, Tokenizer.from_file(path)
        spec = json.loads(self.lib.to_str())
        self.special = [t["content"] for t in spec["added_tokens"]]
        # the part before each match is thrown away, so white space never reaches a token
        steps = (spec.get("pre_tokenizer") or {}).get("pretokenizers") or []
        self.splits = bool(steps) and steps[0].get("behavior") == "Removed" and bool(steps[0].get("invert"))
        alone = self.lib.encode(self.APART, add_special_tokens=False).ids
        self.apart_id = alone[0] if len(alone) == 1 else None
        self.folds = self.splits and "Lowercase" in str(spec.get("normalizer")) and r"[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+" in steps[0]["pattern"].get("Regex", "")
        # a word of letters alone is one piece of the pattern, and its last token is marked
        suffix = self.folds and spec["model"].get("end_of_word_suffix")
        self.last = np.zeros(self.lib.get_vocab_size(), dtype=bool)
        if suffix:
            self.last[[i for token, i in spec["model"]["vocab"].items() if token.endswith(suffix)]] = True
        self.table: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}

    def _one_by_one(self, parts: list[str]) -> list[bytes]:
        return [self.np.array(e.ids, dtype="<u4").tobytes() for e in self.lib.encode_batch_fast(parts, add_special_tokens=False)]

    def _encode(self, parts: list[str]) -> list[bytes]:
        """Ids of each part."""
        words = [p for p in parts if p.isalpha() and (p.isascii() or p.lower().isalpha())] if self.last.any() else []
        if not words:
            return self._set_apart(parts)
        ids = self.np.array(self.lib.encode_batch_fast([" ".join(words)], add_special_tokens=False)[0].ids, dtype="<u4")
        ends = self.np.flatnonzero(self.last[ids])
        if len(ends) != len(words) or ends[-1] != len(ids) - 1:  # each has one end at least, so equal numbers mean one for each
            return self._set_apart(parts)
        made = dict(zip(words, self._cut(ids, ends, 1), strict=True))
        others = [p for p in parts if p not in made]
        made.update(zip(others, self._set_apart(others), strict=True))
        return [made[p] for p in parts]

    def _cut(self, ids, ends, kept: int) -> list[bytes]:
        """The bytes up to each end, with the id there if ``kept`` is 1, else without it."""
        data, out, at = ids.tobytes(), [], 0
        for end in (ends * 4).tolist():
            out.append(data[at : end + 4 * kept])
            at = end + 4
        return out

    def _set_apart(self, parts: list[str]) -> list[bytes]:
        """Ids of parts that are set apart by a control character of one known id, which no part holds."""
        if not parts:
            return []
        joined = f" {self.APART} ".join(parts) + f" {self.APART}"
        if self.apart_id is None or joined.count(self.APART) != len(parts):
            return self._one_by_one(parts)
        ids = self.np.array(self.lib.encode_batch_fast([joined], add_special_tokens=False)[0].ids, dtype="<u4")
        return self._cut(ids, self.np.flatnonzero(ids == self.apart_id), 0)

    def encode_many(self, texts: list[str | None]) -> Iterator[Iterable[bytes]]:
        """The ids of each text, some at a time.  Words that are new to the task are asked for by many texts together."""
        group, held = [], 0
        for text in texts:
            group.append(text)
            held += len(text or "")
            if held >= BATCH_BYTES:
                yield from self._together(group)
                group, held = [], 0
        yield from self._together(group)

    def _together(self, texts: list[str | None]) -> list[Iterable[bytes]]:
        out: list[Iterable[bytes]] = []
        waiting = []
        for i, text in enumerate(texts):
            if not text or not self.splits or len(text) > BATCH_BYTES or any(s in text for s in self.special):
                out.append(self.encode(text))
                continue
            own = self._spaced(text).split(" ")
            made = list(map(self.table.get, own))
            try:
                out.append([b"".join(made)])
            except TypeError:  # the table lacks one
                out.append([])
                waiting.append((i, own, made))
        if waiting:
            new = self._missing({w for _, own, made in waiting for w, ids in zip(own, made, strict=True) if ids is None})
            for i, own, made in waiting:
                out[i] = [b"".join([new[w] if ids is None else ids for w, ids in zip(own, made, strict=True)])]
        return out

    def _spaced(self, text: str) -> str:
        return text.translate(self.SPACES) if "\t" in text or "\r" in text else text.replace("\n", " ")

    def encode(self, text: str | None) -> Iterator[bytes]:
        """The ids of a text, some at a time."""
        if not text:
            return
        if not self.splits or any(s in text for s in self.special):
            yield self._one_by_one([text])[0]
            return
        for piece in text_pieces(self._spaced(text)):
            own = piece.split(" ")
            made = list(map(self.table.get, own))
            if None in made:
                new = self._missing({w for w, ids in zip(own, made, strict=True) if ids is None})
                made = [new[w] if ids is None else ids for w, ids in zip(own, made, strict=True)]
            yield b"".join(made)

    def _missing(self, parts: set[str]) -> dict[str, bytes]:
        """Ids of parts that the table lacks.

        A word with ASCII punctuation after it is the word, then the punctuation; ASCII letters of either case are alike.
        So only stems that are new to the task go to the library.  A full table becomes the older one, where parts are
        still looked up, and what was older is forgotten; both together hold TABLE_SIZE parts.
        """
        if len(self.table) + 2 * len(parts) > TABLE_SIZE // 2:
            self.table, self.older = {}, self.table
        new, plain, split, older = {}, [], {}, self.older.get
        for w in parts:
            if (ids := older(w)) is not None:
                new[w] = ids
                continue
            if not self.folds or (w.isalpha() and (not w.isascii() or w.islower())):
                plain.append(w)
                continue
            stem = w.rstrip(self.PUNCTUATION)
            tail = w[len(stem) :]
            if tail and not stem.lower().isalpha():
                stem, tail = w, ""
            split[w] = (stem.lower() if stem.isascii() else stem, tail)
        stems = set(plain).union(*split.values())
        known = {k: ids for k in set().union(*split.values()) if (ids := self.table.get(k) or older(k)) is not None}
        unknown = [k for k in stems if k not in known]
        known.update(zip(unknown, self._encode(unknown) if unknown else (), strict=True))
        new.update((w, known[w]) for w in plain)
        new.update((w, known[stem] + known[tail]) for w, (stem, tail) in split.items())
        self.table.update(known)
        self.table.update(new)
        for w in [w for found in (known, new) for w in found if len(w) > LONGEST_PART]:
            self.table.pop(w, None)
        return new


@lru_cache(maxsize=4)
def word_encoder(path: str) -> WordEncoder:
    """The encoder of a Python worker: tasks that run in one worker share its file and its table."""
    return WordEncoder(path)


kept_by_worker(word_encoder.cache_clear)


def token_counts(documents: DataFrame, model: str = "piece_bpe_32k.model", limit: int = MAX_TOKENS) -> DataFrame:
    """Per document: doc_id, n_bytes, n_tokens, over_limit."""

    def make():
        counter = PieceCounter(tokenizer_path(model))

        def step(ids, texts):
            return [(i, len(utf8(t)), n, n > limit) for i, t, n in zip(ids, texts, counter.counts(texts), strict=True)]

        return step

    schema = fields(doc_id="long", n_bytes="long", n_tokens="long", over_limit="boolean")
    return map_rows(pick(documents, "doc_id", "text"), schema, make)


def corpus_tokens(counts: DataFrame) -> DataFrame:
    """Totals of a table of token counts: n_docs, n_bytes, n_tokens, n_over."""
    over = F.sum(F.col("over_limit").cast("long"))
    return counts.agg(F.count("*").alias("n_docs"), F.sum("n_bytes").alias("n_bytes"), F.sum("n_tokens").alias("n_tokens"), over.alias("n_over"))
