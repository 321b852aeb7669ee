"""Packing by power-of-two decomposition.

A document's ids, closed by an end id, are cut into pieces whose lengths are powers of two: as many
of the full length as fit, then one piece for each binary digit of the rest. Each piece is a
sequence of its own and sequences of one length form a bucket, so no sequence crosses documents and
none needs padding. The bucket number stands in the upper bits of the sequence id.

Tokenizing is done once for each distinct white-space-separated chunk that a worker sees: this
vocabulary's pre-tokenizer never joins characters across white space, so a document's ids are its
chunks' ids in a row. `encode_documents` is tested against whole-text encoding.

One pass over the input without any shuffle; a worker holds the words of one block of text and a
bounded table of chunks.

Edge cases: null or empty text gives the end id alone, one piece of length 1. Repeated rows and
repeated or null doc_ids give pieces of their own, with their own sequence ids. Very long texts give
more full pieces. An empty table gives no piece. Other columns are ignored.
"""

from __future__ import annotations

import os
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from refaudit.llm.frames import kept, map_frames
from refaudit.llm.words import WordTable, blocks

END_ID = 1
LONGEST = 2048
#: Distinct chunks, letter chunks and their ids remembered by a worker before its tables start anew.
CHUNKS, STEMS, STORED = 500_000, 600_000, 12_000_000
#: Ids whose pieces are handed on together, but for one longer document.
FRAME_IDS = 1 << 18
#: sequence_id = bucket * BUCKET_SPAN + number.
BUCKET_SPAN = 1 << 56
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, ids array<int>"


class ChunkTokenizer:
    """ids of whole texts, by a table of the chunks seen so far.

    The vocabulary ignores case, so chunks are told apart after lower-casing A-Z. A chunk of letters
    is one pre-token, and each pre-token ends with a vocabulary entry that carries the end mark; so
    new letter chunks are encoded many at a time and cut at those entries. A full stop or comma
    behind letters is a pre-token of its own. Every other chunk is encoded by itself.
    """

    #: Letter chunks encoded in one call.
    JOINED = 1000
    TAILS = (ord("."), ord(","))

    def __init__(self, path: str, limit: int = CHUNKS):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        vocabulary = self.tokenizer.get_vocab()
        self.closes = np.zeros(1 + max(vocabulary.values()), bool)
        self.closes[[i for entry, i in vocabulary.items() if entry.endswith("</w>")]] = True
        self.tail_ids = {t: self.tokenizer.encode(chr(t), add_special_tokens=False).ids for t in self.TAILS}
        self.table = WordTable(self._describe, limit)
        self._clear()

    def _clear(self) -> None:
        self.flat, self.fill = np.empty(1 << 16, np.uint32), 0
        self.stems: dict[str, int] = {}
        self.places = np.empty((1 << 14, 2), np.int32)

    def _store(self, ids: np.ndarray) -> int:
        """Place of `ids` in the flat store."""
        at, self.fill = self.fill, self.fill + len(ids)
        if self.fill > len(self.flat):
            self.flat = np.concatenate([self.flat[:at], np.empty(self.fill + len(self.flat), np.uint32)])
        self.flat[at : self.fill] = ids
        return at

    def _encode_each(self, texts: list[str]) -> list[list[int]]:
        return [e.ids for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _learn(self, stems: list[str]) -> None:
        for k in range(0, len(stems), self.JOINED):
            part = stems[k : k + self.JOINED]
            ids = np.array(self.tokenizer.encode(" ".join(part), add_special_tokens=False).ids, np.uint32)
            stops = np.flatnonzero(self.closes[ids]) + 1
            if len(stops) != len(part):  # a letter that lower-cases to something else
                each = self._encode_each(part)
                ids = np.array([i for own in each for i in own], np.uint32)
                stops = np.cumsum([len(own) for own in each])
            sizes, at, first = np.diff(stops, prepend=0), self._store(ids), len(self.stems)
            if first + len(part) > len(self.places):
                self.places = np.concatenate([self.places, np.empty((first + len(part), 2), np.int32)])
            self.places[first : first + len(part), 0], self.places[first : first + len(part), 1] = at + stops - sizes, sizes
            self.stems.update(zip(part, range(first, first + len(part)), strict=True))

    def _stem(self, text: str, word: bytes) -> str | None:
        """The letters of a chunk that is a pre-token with or without a tail, else None."""
        stem = text[:-1] if word[-1] in self.TAILS else text
        # Some capital letters lower-case to a letter and a mark, which a tail would join.
        return stem if stem.isalpha() and (word.isascii() or stem.lower().isalpha()) else None

    def _describe(self, words: list[bytes]) -> np.ndarray:
        if self.table.used == 0 and (len(self.stems) > STEMS or self.fill > STORED):
            self._clear()
        texts = [w.decode("utf-8", "surrogatepass") for w in words]
        stems = list(map(self._stem, texts, words))
        self._learn([s for s in dict.fromkeys(stems) if s is not None and s not in self.stems])
        known = self.stems
        out = self.places[np.fromiter((0 if s is None else known[s] for s in stems), np.int64, len(stems))].astype(np.int64)
        odd = [i for i, s in enumerate(stems) if s is None]
        for i, ids in zip(odd, self._encode_each([texts[i] for i in odd]), strict=True):
            out[i] = self._store(np.array(ids, np.uint32)), len(ids)
        lasts = np.fromiter((w[-1] for w in words), np.uint8, len(words))
        lasts[odd] = 0
        for byte, tail in self.tail_ids.items():
            at = np.flatnonzero(lasts == byte)
            starts, sizes = out[at, 0], out[at, 1]
            grown = sizes + len(tail)
            ends = np.cumsum(grown)
            block = np.empty(int(grown.sum()), np.uint32)
            tails = (ends[:, None] - len(tail) + np.arange(len(tail))).ravel()
            body = np.ones(len(block), bool)
            body[tails] = False
            block[tails] = np.tile(np.array(tail, np.uint32), len(at))
            first = np.cumsum(sizes) - sizes
            block[body] = self.flat[np.arange(int(sizes.sum())) + np.repeat(starts - first, sizes)]
            out[at, 0], out[at, 1] = self._store(block) + ends - grown, grown
        return out

    def encode_documents(self, texts: list, end_id: int = END_ID) -> Iterator[np.ndarray]:
        """For each text its ids and the end id, as unsigned 32-bit integers."""
        for _, raw in blocks(texts):
            words, ends = self.table.encode(raw)
            at = self.table.features(words)
            sizes = at[:, 1] if len(words) else np.empty(0, np.int64)
            reach = np.concatenate([[0], np.cumsum(sizes)])
            ids = self.flat[np.arange(reach[-1]) + np.repeat(at[:, 0] - reach[:-1], sizes)] if len(words) else np.empty(0, np.uint32)
            bounds = reach[ends]
            for a, b in zip(bounds[:-1], bounds[1:], strict=True):
                yield np.append(ids[a:b], np.uint32(end_id))


def binary_pieces(n: int, longest: int = LONGEST) -> list[tuple[int, int]]:
    """(start, length) of the pieces of n ids, longest first; every length is a power of two."""
    out = [(k * longest, longest) for k in range(n // longest)]
    at, rest = n - n % longest, n % longest
    while rest:
        size = 1 << (rest.bit_length() - 1)
        out.append((at, size))
        at, rest = at + size, rest - size
    return out


def _cutter(path: str, longest: int, with_ids: bool):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        # The next task of this worker finds the table filled.
        coder = kept(f"chunks {path}", lambda: ChunkTokenizer(path))
        for batch in batches:
            keys = batch["doc_id"]
            rows: dict[str, list] = {"at": [], "start": [], "length": [], "ids_crc32": [], "doc_tokens": [], "ids": []}
            held = 0
            for i, ids in enumerate(coder.encode_documents(list(batch["text"]))):
                little = ids.astype("<u4").tobytes()
                for start, size in binary_pieces(len(ids), longest):
                    rows["at"].append(i)
                    rows["start"].append(start)
                    rows["length"].append(size)
                    rows["ids_crc32"].append(zlib.crc32(little[4 * start : 4 * (start + size)]))
                    rows["doc_tokens"].append(len(ids))
                    if with_ids:
                        rows["ids"].append(ids[start : start + size].astype(np.int32))
                held += len(ids)
                if held > FRAME_IDS:
                    yield _frame(rows, keys, with_ids)
                    rows, held = {k: [] for k in rows}, 0
            if rows["at"]:
                yield _frame(rows, keys, with_ids)

    return run


def _frame(rows: dict[str, list], keys: pd.Series, with_ids: bool) -> pd.DataFrame:
    out = pd.DataFrame({k: v for k, v in rows.items() if k not in ("at", "ids")})
    out.insert(0, "doc_id", keys.iloc[rows["at"]].to_numpy())
    if with_ids:
        out["ids"] = rows["ids"]
    return out


def pack(docs: DataFrame, tokenizer_path: str, text_col: str = "text", id_col: str = "doc_id", longest: int = LONGEST, with_ids: bool = True) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset (0), bucket, and its ids if asked."""
    if longest < 1 or longest & (longest - 1):
        raise ValueError("longest must be a power of two")
    schema = PIECES if with_ids else PIECES.rpartition(",")[0]
    pieces = map_frames(docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")), _cutter(tokenizer_path, longest, with_ids), schema)
    bucket = F.round(F.log2("length")).cast("long")
    # The number is made in the task that cuts: partition and place, the same whenever that task runs again.
    out = pieces.withColumn("bucket", bucket).withColumn("sequence_id", F.col("bucket") * F.lit(BUCKET_SPAN) + F.monotonically_increasing_id()).withColumn("offset", F.lit(0).cast("long"))
    return out.select("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "bucket", *(["ids"] if with_ids else []))
