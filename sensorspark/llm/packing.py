"""Shortest-pack-first packing over the histogram of piece lengths."""

from __future__ import annotations

import os
import sys
import unicodedata
import zlib
from array import array

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, cut, spread_rank

#: White space other than blank, tab, line feed and carriage return, letters whose lower case depends on their place, and the mark of special tokens: such texts are encoded whole.
UNUSUAL = (*"\x0b\x0c\x1c\x1d\x1e\x1f\x85\xa0\u1680\u2000\u2001\u2002\u2003\u2004\u2005\u2006\u2007\u2008\u2009\u200a\u2028\u2029\u202f\u205f\u3000\u03a3\u0130", "<|")
CACHE_ENTRIES, CACHE_CHARS, MARKS, BATCH = 500_000, 40, ".,;:!?", 1_500


def byte_letters() -> dict[int, str]:
    """Letters that stand for bytes in byte-level vocabularies: printable bytes for themselves, the others from 256 on in order."""
    shown = {*range(33, 127), *range(161, 173), *range(174, 256)}
    hidden = [b for b in range(256) if b not in shown]
    return {b: chr(256 + k) for k, b in enumerate(hidden)}


BYTE_LETTERS = byte_letters()


class WordEncoder:
    """Ids of a lower-casing tokenizer whose pieces never cross white space, with a bounded cache of words.

    Gives exactly the ids of encoding the whole text: texts where lower-casing, composition or white
    space could differ between Python and the tokenizer are encoded whole.
    """

    def __init__(self, path: str, entries: int = CACHE_ENTRIES):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.model = self.tokenizer.model
        self.cache: dict[str, bytes] = {}
        self.entries = entries
        self.marks = dict(zip(MARKS, self.whole(list(MARKS))))

    def whole(self, texts: list[str]) -> list[bytes]:
        got = self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)
        return [array("I", e.ids).tobytes() for e in got]

    def letters(self, word: str) -> bytes:
        """Ids of a composed lower-case word of letters: one piece, so the merges can be applied to its bytes at once."""
        text = word if word.isascii() else word.encode().decode("latin-1").translate(BYTE_LETTERS)
        return array("I", [t.id for t in self.model.tokenize(text)]).tobytes()

    def encode(self, texts: list[str]) -> list[bytes]:
        """Little-endian unsigned 32-bit ids of each text."""
        words: list[list[str] | None] = []
        missing: set[str] = set()
        cache = self.cache
        for text in texts:
            low = text.lower()
            plain = text.isascii() or (unicodedata.is_normalized("NFC", text) and unicodedata.is_normalized("NFC", low))
            if not plain or any(x in text for x in UNUSUAL):
                words.append(None)
                continue
            parts = low.split()
            words.append(parts)
            missing.update(set(parts).difference(cache))
        surplus = self.learn(missing)
        odd = [k for k, w in enumerate(words) if w is None]
        whole = dict(zip(odd, self.whole([texts[k] for k in odd])))
        out = [whole[k] if w is None else b"".join(map(cache.__getitem__, w)) for k, w in enumerate(words)]
        for w in surplus:
            del cache[w]
        return out

    def learn(self, missing: set[str]) -> list[str]:
        """Put the ids of ``missing`` words into the cache; returns those that are to leave it after use.

        Letters followed by one mark are two pieces for the tokenizer, so the letters are looked up without the mark.
        """
        cache = self.cache
        marked = {w for w in missing if w[-1] in MARKS and w[:-1].isalpha()}
        names = list((missing - marked) | ({w[:-1] for w in marked} - cache.keys()))
        room = self.entries - len(cache)
        other = [w for w in names if not w.isalpha()]
        for s in range(0, len(other), 20_000):
            cache.update(zip(other[s : s + 20_000], self.whole(other[s : s + 20_000])))
        for w in names:
            if w.isalpha():
                cache[w] = self.letters(w)
        for w in marked:
            cache[w] = cache[w[:-1]] + self.marks[w[-1]]
        added = [*names, *marked]
        return [w for k, w in enumerate(added) if k >= room or len(w) > CACHE_CHARS]


def encoder(path: str, entries: int = CACHE_ENTRIES) -> WordEncoder:
    """One encoder per worker process, kept between tasks."""
    held = sys.modules[__name__].__dict__.setdefault("_encoders", {})
    if (path, entries) not in held:
        held.clear()
        held[path, entries] = WordEncoder(path, entries)
    return held[path, entries]


def pieces(
    docs: DataFrame, tokenizer: str, capacity: int = 4096, end_id: int = 2, with_ids: bool = False, id_col: str = "doc_id", text_col: str = "text", cache_entries: int = CACHE_ENTRIES
) -> DataFrame:
    """Token pieces of each whole document, cut at every ``capacity`` ids; null text is empty and has the end id alone.

    ``cache_entries`` words at most are remembered by a worker, which trades memory against time and changes no id.
    Returns doc_id, start, length, ids_crc32, doc_tokens and, if asked for, ids (array of int).
    """

    def make():
        enc, tail = encoder(tokenizer, cache_entries), np.array([end_id], dtype="<u4").tobytes()

        def step(batch: pa.RecordBatch) -> dict:
            out: dict[str, list] = {n: [] for n in ("doc_id", "start", "length", "ids_crc32", "doc_tokens", "ids")}
            keys = batch.column(0).to_pylist()
            for s in range(0, len(keys), BATCH):
                texts = [t or "" for t in batch.column(1).slice(s, BATCH).to_pylist()]
                for key, ids in zip(keys[s : s + BATCH], enc.encode(texts)):
                    ids += tail
                    for at in range(0, len(ids), 4 * capacity):
                        part = ids[at : at + 4 * capacity]
                        out["doc_id"].append(key)
                        out["start"].append(at // 4)
                        out["length"].append(len(part) // 4)
                        out["ids_crc32"].append(zlib.crc32(part))
                        out["doc_tokens"].append(len(ids) // 4)
                        if with_ids:
                            out["ids"].append(np.frombuffer(part, dtype="<u4"))
            return out

        return step

    schema = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long" + ", ids array<int>" * with_ids
    return arrow_map(docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("string")), schema, make)


def shortest_pack_first(histogram: dict[int, int], capacity: int) -> list[tuple[int, tuple[int, ...]]]:
    """[(count, lengths)]: packing patterns and how often each is used.

    Lengths are placed longest first, each into the packs with most room; a pattern's count is split when
    fewer pieces than packs are left. Where no open pack has room, new packs take as many pieces of the
    length as fit. The work depends on the number of distinct lengths, not on pieces.
    """
    by_room: dict[int, list[list]] = {}
    done: list[tuple[int, tuple[int, ...]]] = []
    for length in sorted(histogram, reverse=True):
        left = histogram[length]
        while left:
            room = max(by_room, default=-1)
            if room < length:
                per = capacity // length
                new = [(left // per, (length,) * per), (1, (length,) * (left % per))]
                new = [(count, lengths, capacity - length * len(lengths)) for count, lengths in new if count and lengths]
                left = 0
            else:
                held = by_room[room]
                count, lengths = held.pop()
                if count > left:
                    held.append([count - left, lengths])
                    count = left
                if not held:
                    del by_room[room]
                left -= count
                new = [(count, (*lengths, length), room - length)]
            for count, lengths, room in new:
                if room:
                    by_room.setdefault(room, []).append([count, lengths])
                else:
                    done.append((count, lengths))
    return done + [(c, ls) for held in by_room.values() for c, ls in held]


def slots(patterns: list[tuple[int, tuple[int, ...]]]) -> dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """By length: first rank, first sequence and offset of every slot; ranks of a slot go to successive sequences."""
    first, taken, found = 0, {}, {}
    for count, lengths in patterns:
        at = 0
        for length in lengths:
            found.setdefault(length, []).append((taken.get(length, 0), first, at))
            taken[length] = taken.get(length, 0) + count
            at += length
        first += count
    return {k: tuple(np.array(x, dtype=np.int64) for x in zip(*v)) for k, v in found.items()}


def place(parts: DataFrame, capacity: int = 4096) -> DataFrame:
    """``parts`` (doc_id, start, length, ...) with sequence_id and offset by shortest-pack-first.

    The histogram has at most ``capacity`` rows and is all the driver sees; pieces meet their pattern's
    slots by rank among the pieces of their length.
    """
    counts = {r["length"]: r["n"] for r in parts.groupBy("length").agg(F.count("*").alias("n")).collect()}
    table = slots(shortest_pack_first(counts, capacity))
    ranked = spread_rank(parts, ["length"], ["doc_id", "start", "ids_crc32"], "rank")
    kept = [c for c in parts.columns if c not in ("sequence_id", "offset")]
    at = kept.index("length")

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            length, rank = batch.column(at).to_numpy(), batch.column(len(kept)).to_numpy()
            seq, off = np.zeros(len(rank), dtype=np.int64), np.zeros(len(rank), dtype=np.int64)
            for value in np.unique(length):
                rows = np.flatnonzero(length == value)
                first, sequence, offset = table[int(value)]
                k = np.searchsorted(first, rank[rows], side="right") - 1
                seq[rows], off[rows] = sequence[k] + rank[rows] - first[k], offset[k]
            return {**{n: batch.column(i) for i, n in enumerate(kept)}, "sequence_id": seq, "offset": off}

        return step

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in parts.select(*kept).schema)
    return arrow_map(ranked.select(*kept, "rank"), f"{schema}, sequence_id long, offset long", make)


def pack(docs: DataFrame, tokenizer: str, capacity: int = 4096, end_id: int = 2, id_col: str = "doc_id", text_col: str = "text", cache_entries: int = CACHE_ENTRIES) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset.

    Every document, null and empty ones too, ends with ``end_id``; every id lies in exactly one piece;
    pieces of a sequence lie gapless from offset 0. Repeated rows and equal lengths are placed in order
    of doc_id and start. An empty table gives an empty result.
    """
    return place(cut(pieces(docs, tokenizer, capacity, end_id, id_col=id_col, text_col=text_col, cache_entries=cache_entries)), capacity)
