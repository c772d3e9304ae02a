"""Operator 7: packing token pieces into sequences, shortest pack first over the length histogram.

A document of L tokens (its ids, then the end id) gives L // 4096 full pieces and one rest. Only the histogram of piece lengths
reaches the driver: 4096 numbers at any corpus size. Lengths are placed longest first, each into the open packs with the most
room left; packs that look alike are one pattern with a count, so the work follows the number of patterns, not of documents.
Documents join their patterns by rank among the pieces of their length: rank inside (length, slice) plus the slice's offset, so
no task sorts all pieces of one length, however many copies share it.

Null texts are empty (one token, the end id); repeated rows are packed like any others; an empty table gives no rows.
"""

from __future__ import annotations

import heapq
import json
import os
import re
import zlib
from array import array
from collections import defaultdict
from collections.abc import Iterator
from itertools import chain
from unicodedata import is_normalized

import numpy as np
from linestate import _tokenizer_assets
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .byte_bpe import slabs
from .common import stored, table
from .merges import Merges, looked_up

VOCABULARY = "word_bpe_49k.json"
CAPACITY = 4096
END = 2
SLICES = 64
#: Bytes of words that a worker remembers before it begins anew, and characters that it encodes at once.
REMEMBER_BYTES, AT_ONCE = 96 << 20, 1 << 20
#: What a dictionary entry takes beside the characters and ids, and the length up to which words are remembered.
ENTRY, LONGEST = 200, 64
#: The vocabulary's split of lower-case text, for ASCII and in general.
ASCII_PIECES = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[a-z]+|[0-9]|[^\sa-z0-9]+").findall
LATIN_PIECES = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+").findall
#: White space as the vocabulary's normaliser knows it; no token spans it, so words are encoded one by one and remembered.
BREAKS = re.compile("[\t-\r \x85\xa0  -     　]+")
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"
NAMES = [x.split()[0] for x in PIECES.split(", ")]


def words_of(text: str) -> list[str]:
    """str.split() knows four separators more than the normaliser does; texts that hold them go by the pattern."""
    return BREAKS.split(text) if any(c in text for c in "\x1c\x1d\x1e\x1f") else text.split()


def vocabulary(path: str | None = None) -> dict:
    """What a worker needs to encode, of fixed size: the library's own file, and its merges as arrays of ids."""
    with open(path or _tokenizer_assets.path(VOCABULARY), encoding="utf-8") as f:
        whole = f.read()
    model = json.loads(whole)["model"]
    ids, suffix = model["vocab"], model["end_of_word_suffix"]
    # the printable stand-ins of bytes: those that print stand for themselves, the others for the code points from 256 on
    printed = [*range(33, 127), *range(161, 173), *range(174, 256)]
    stands = {b: chr(b) for b in printed} | {b: chr(256 + k) for k, b in enumerate(x for x in range(256) if x not in set(printed))}
    inner, last = (np.array([ids.get(stands[b] + end, -1) for b in range(256)], np.int64) for end in ("", suffix))
    pairs = np.array([(ids[a], ids[b], ids[a + b]) for a, b in model["merges"]], np.int64)
    return {"file": whole, "inner": inner, "last": last, "pairs": pairs}


class WordEncoder:
    """Encodes word by word and remembers words. Words of plain Latin letters, digits and marks, where the vocabulary's normaliser is
    lower case and its split is provably the one below, are merged here, many at once; all others go to the library."""

    def __init__(self, path: str | None = None, held: dict | None = None):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        held = held or vocabulary(path)
        self.file, self.tokenizer = held["file"], None
        self.inner, self.last = held["inner"], held["last"]
        left, right, product = held["pairs"].T
        self.merges = Merges(left, right, np.arange(len(left)), product)
        self.whole = bool((self.inner >= 0).all() and (self.last >= 0).all())
        self.known: dict[str, bytes] = {"": b""}
        self.held = 0

    def by_library(self, words: list[str]) -> list[bytes]:
        if self.tokenizer is None:
            from tokenizers import Tokenizer

            self.tokenizer = Tokenizer.from_str(self.file)
        return [array("I", x.ids).tobytes() for x in self.tokenizer.encode_batch_fast(words, add_special_tokens=False)]

    def merged(self, pieces: list[str]) -> list[bytes]:
        """Ids of pieces that the split made."""
        data = [x.encode() for x in pieces]
        sizes = np.fromiter(map(len, data), np.int64, len(data))
        letters = np.frombuffer(b"".join(data), np.uint8)
        symbols = self.inner[letters]
        ends = np.cumsum(sizes) - 1
        symbols[ends] = self.last[letters[ends]]
        ids, left = self.merges.merge(symbols, sizes)
        packed, stops = ids.astype("<u4").tobytes(), (4 * np.cumsum(left)).tolist()
        return [packed[p:q] for p, q in zip([0, *stops], stops, strict=False)]

    def learn(self, words: list[str]) -> None:
        known, mine, cut, other = self.known, [], [], []
        plain = [x for x in words if x.isalpha() and x.isascii()] if self.whole else []
        lows = list(map(str.lower, plain))
        for word in words if not plain else (x for x in words if not (x.isalpha() and x.isascii())):
            # special tokens are told by case
            if not self.whole or "<|" in word or not word.isprintable():
                other.append(word)
            elif word.isascii():
                mine.append(word)
                cut.append(ASCII_PIECES(word.lower()))
            elif max(word) < "\u0250" and "\u0130" not in word and is_normalized("NFC", word):
                mine.append(word)
                cut.append(LATIN_PIECES(word.lower()))
            else:
                other.append(word)
        # a known word of lower-case letters is a piece as well
        pieces = list({*lows, *chain.from_iterable(cut)}.difference(known))
        ids = dict(zip(pieces, self.merged(pieces), strict=True)) if pieces else {}
        of = lambda x: ids.get(x) or known[x]
        found = [of(x) for x in lows] + [of(own[0]) if len(own) == 1 else b"".join(map(of, own)) for own in cut]
        if other:
            found += self.by_library(other)
        known.update(zip([*plain, *mine, *other], found, strict=True))
        self.held += ENTRY * len(words) + sum(map(len, words)) + sum(map(len, found))

    def encoded(self, parts: list[str]) -> list[bytes]:
        """Ids of parts that begin and end between words, as little-endian unsigned 32-bit numbers."""
        if self.held > REMEMBER_BYTES:
            self.known, self.held = {"": b""}, 0
        out, new = looked_up(self.known, [words_of(x) for x in parts], self.learn)
        for word in new:
            if len(word) > LONGEST:
                self.held -= ENTRY + len(word) + len(self.known.pop(word))
        return out

    def batches(self, texts: list[str | None]) -> Iterator[tuple[int, bytes]]:
        """(row, ids) in order of rows; a long text comes in several parts, an empty one in one."""
        rows, parts, size = [], [], 0
        for row, text in enumerate(texts):
            for part in slabs(text or "", AT_ONCE):
                if parts and size + len(part) > AT_ONCE:
                    yield from zip(rows, self.encoded(parts), strict=True)
                    rows, parts, size = [], [], 0
                rows.append(row)
                parts.append(part)
                size += len(part)
        yield from zip(rows, self.encoded(parts), strict=True)

    def encode(self, text: str | None) -> np.ndarray:
        return np.frombuffer(b"".join(x for _, x in self.batches([text])), "<u4")


def pieces_of(rows: Iterator[tuple[int, bytes]], doc_ids: list, capacity: int, end: int) -> Iterator[tuple[int | None, int, int, int, int]]:
    """(doc_id, start, length, ids_crc32, doc_tokens) of the pieces of each row, whose parts come one after another."""

    def cut(row: int, parts: list[bytes]) -> Iterator[tuple[int | None, int, int, int, int]]:
        whole = memoryview(b"".join([*parts, end.to_bytes(4, "little")]))
        for at in range(0, len(whole), 4 * capacity):
            part = whole[at : at + 4 * capacity]
            yield doc_ids[row], at // 4, len(part) // 4, zlib.crc32(part), len(whole) // 4

    now, parts = None, []
    for row, packed in rows:
        if row != now and now is not None:
            yield from cut(now, parts)
            parts = []
        now = row
        parts.append(packed)
    if now is not None:
        yield from cut(now, parts)


def cut(docs: DataFrame, capacity: int = CAPACITY, end: int = END, path: str | None = None) -> DataFrame:
    """Pieces of at most `capacity` ids, with checksums."""

    shared = docs.sparkSession.sparkContext.broadcast({"vocabulary": vocabulary(path)})  # of fixed size; what a worker builds from it lives with its copy

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = shared.value
        if "encoder" not in held:
            held["encoder"] = WordEncoder(held=held["vocabulary"])
        encoder = held["encoder"]
        for batch in batches:
            rows = list(pieces_of(encoder.batches(batch.column("text").to_pylist()), batch.column("doc_id").to_pylist(), capacity, end))
            columns = zip(*rows, strict=True) if rows else [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in columns], names=NAMES)
    return docs.select("doc_id", "text").mapInArrow(run, PIECES)


def plan(histogram: dict[int, int], capacity: int = CAPACITY) -> list[tuple[tuple[int, ...], int]]:
    """(lengths in a pack, number of such packs)."""
    open_packs: dict[int, list[tuple[tuple[int, ...], int]]] = defaultdict(list)
    rooms: list[int] = []  # the negative room of what is open, most room first
    done: list[tuple[tuple[int, ...], int]] = []

    def keep(pack: tuple[int, ...], n: int, room: int) -> None:
        if room == 0:
            done.append((pack, n))
        else:
            if not open_packs[room]:
                heapq.heappush(rooms, -room)
            open_packs[room].append((pack, n))

    for length in sorted((x for x, n in histogram.items() if n > 0), reverse=True):
        left = histogram[length]
        while left:
            if rooms and -rooms[0] >= length:
                room = -rooms[0]
                pack, n = open_packs[room].pop()
                if not open_packs[room]:
                    heapq.heappop(rooms)
                used = min(left, n)
                if n > used:
                    keep(pack, n - used, room)
                keep((*pack, length), used, room - length)
                left -= used
            else:
                # as many copies of this length as fill the packs best: one pattern with a count, then one for what is over
                each = min(capacity // length, left)
                packs = left // each
                keep((length,) * each, packs, capacity - each * length)
                left -= packs * each
    return done + [x for packs in open_packs.values() for x in packs]


def runs(packs: list[tuple[tuple[int, ...], int]]) -> dict[int, np.ndarray]:
    """For every length, rows (first rank, first sequence, offset) in order of rank; ranks of a run go to sequences one by one."""
    found: dict[int, list[tuple[int, int, int]]] = defaultdict(list)
    rank: dict[int, int] = defaultdict(int)
    sequence = 0
    for pack, n in packs:
        at = 0
        for length in pack:
            found[length].append((rank[length], sequence, at))
            rank[length] += n
            at += length
        sequence += n
    return {length: np.array(x, np.int64) for length, x in found.items()}


def pack(docs: DataFrame, capacity: int = CAPACITY, end: int = END, path: str | None = None) -> DataFrame:
    """Every piece with its sequence_id and offset."""
    pieces = stored(cut(docs, capacity, end, path), "pack-pieces").withColumn("slice", F.pmod(F.xxhash64("doc_id", "start", "ids_crc32"), F.lit(SLICES)).cast("int"))
    counts = pieces.groupBy("length", "slice").count()
    cells = counts.orderBy("length", "slice").collect()  # capacity * SLICES numbers at most
    histogram: dict[int, int] = defaultdict(int)
    base: dict[tuple[int, int], int] = {}
    for x in cells:
        base[x["length"], x["slice"]] = histogram[x["length"]]
        histogram[x["length"]] += x["count"]
    table_of = runs(plan(histogram, capacity))
    ranked = pieces.withColumn("rank", F.row_number().over(Window.partitionBy("length", "slice").orderBy("doc_id", "start")).cast("long") - 1)
    shared = docs.sparkSession.sparkContext.broadcast((base, table_of))

    def assign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        base, table_of = shared.value
        for batch in batches:
            length, piece_slice, rank = (batch.column(x).to_numpy() for x in ("length", "slice", "rank"))
            sequence, offset = np.zeros(len(length), np.int64), np.zeros(len(length), np.int64)
            order = np.lexsort((piece_slice, length))
            edges = np.flatnonzero(np.diff(length[order]) | np.diff(piece_slice[order])) + 1
            for rows in np.split(order, edges) if len(order) else ():
                key = (int(length[rows[0]]), int(piece_slice[rows[0]]))
                mine, table = rank[rows] + base[key], table_of[key[0]]
                run = np.searchsorted(table[:, 0], mine, side="right") - 1
                sequence[rows], offset[rows] = table[run, 1] + mine - table[run, 0], table[run, 2]
            yield pa.RecordBatch.from_arrays([*(batch.column(x.split()[0]) for x in PIECES.split(", ")), pa.array(sequence), pa.array(offset)], names=[*(x.split()[0] for x in PIECES.split(", ")), "sequence_id", "offset"])

    return ranked.mapInArrow(assign, f"{PIECES}, sequence_id long, offset long")


def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage, the last: the pieces of all documents with their places."""
    return pack(docs)
