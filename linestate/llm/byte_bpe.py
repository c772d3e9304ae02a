"""Operator 2: byte-level BPE encoding and decoding with a segment tree.

A piece of n bytes keeps its live parts as a linked list over byte positions. A segment tree over the positions stores, for
every live part, the rank of the pair that begins there; its root is the leftmost pair of minimum rank. A merge is three point
updates (the merged part, the absorbed one, the left neighbour), each logarithmic, so a piece of n bytes costs O(n log n)
whatever its merges are. The trees of many short pieces are worked side by side (merges.py).

Text is cut where white space follows something else; the pattern never matches across such a place, so that what lies between
(a chunk: white space, then none) is split and encoded by itself. Encoded chunks are kept in a table of bounded size on each
worker. A long text is taken in slabs of whole chunks, so that working memory does not grow with it beyond the text itself.

Null texts are empty: no tokens. Any text round-trips: every single byte has a rank. No row is dropped, other columns are kept;
repeated rows get equal results; an empty table gives no rows; a column named like the new one is replaced.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator
from itertools import chain

import numpy as np
from linestate import _tokenizer_assets
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession

from .common import extended, table
from .merges import Merges, looked_up

RANKS = "byte_bpe_multi_50k.tiktoken"
#: Bytes of finished chunks that a worker remembers before it begins anew, and characters that it encodes at once.
REMEMBER_BYTES, AT_ONCE = 128 << 20, 1 << 21
#: What a dictionary entry takes beside the characters and ids, and the length up to which chunks are remembered.
ENTRY, LONGEST = 200, 64
#: White space as the pattern knows it.
SPACE = "\t-\r \x85\xa0  -     　"
CHUNK = re.compile(f"[{SPACE}]*[^{SPACE}]+|[{SPACE}]+")
EDGE = re.compile(f"(?<=[^{SPACE}])(?=[{SPACE}])")


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(token): int(rank) for token, rank in (line.split() for line in f if line.strip())}


def slabs(text: str, at_once: int = AT_ONCE) -> Iterator[str]:
    """The text in parts of about at_once characters that end where a chunk ends."""
    at = 0
    while len(text) - at > at_once and (edge := EDGE.search(text, at + at_once)):
        yield text[at : edge.start()]
        at = edge.start()
    yield text[at:] if at else text


class SegmentTreeBpe:
    def __init__(self, path: str | None = None, ranks: dict[bytes, int] | None = None):
        self.ranks = ranks or load_ranks(path or _tokenizer_assets.path(RANKS))
        self.tokens = {rank: token for token, rank in self.ranks.items()}
        self.names = {rank: str(rank) for rank in self.tokens}
        self.single = np.array([self.ranks[bytes([b])] for b in range(256)], np.int64)
        get = self.ranks.get
        pairs = [(a, b, rank) for token, rank in self.ranks.items() for k in range(1, len(token)) if (a := get(token[:k])) is not None and (b := get(token[k:])) is not None]
        left, right, rank = np.array(pairs, np.int64).reshape(-1, 3).T
        self.merges = Merges(left, right, rank, rank)
        self.pieces = regex.compile(_tokenizer_assets.PATTERN).findall
        self.known: dict[str, bytes] = {}
        self.held = 0

    def merge(self, piece: bytes) -> list[int]:
        """Ids of one piece."""
        return np.frombuffer(self.merged([piece])[0], "<u4").tolist()

    def merged(self, pieces: list[bytes]) -> list[bytes]:
        """Ids of each piece, as little-endian unsigned 32-bit numbers."""
        found = [self.ranks.get(x) for x in pieces]
        open_ = [i for i, x in enumerate(found) if x is None]
        out = [b"" if x is None else x.to_bytes(4, "little") for x in found]
        if open_:
            data = [pieces[i] for i in open_]
            ids, left = self.merges.merge(self.single[np.frombuffer(b"".join(data), np.uint8)], np.fromiter(map(len, data), np.int64, len(data)))
            packed, ends = ids.astype("<u4").tobytes(), (4 * np.cumsum(left)).tolist()
            for i, p, q in zip(open_, [0, *ends], ends, strict=False):
                out[i] = packed[p:q]
        return out

    def learn(self, chunks: list[str]) -> None:
        # a run of ASCII letters, or one after a space, is one piece
        cut = [[x] if x.isascii() and (x.isalpha() or x[0] == " " and x[1:].isalpha()) else self.pieces(x) for x in chunks]
        pieces = list(set(chain.from_iterable(cut)))
        ids = dict(zip(pieces, self.merged([x.encode() for x in pieces]), strict=True))
        found = [ids[own[0]] if len(own) == 1 else b"".join(map(ids.__getitem__, own)) for own in cut]
        self.known.update(zip(chunks, found, strict=True))
        self.held += ENTRY * len(chunks) + sum(map(len, chunks)) + sum(map(len, found))

    def encoded(self, parts: list[str]) -> list[bytes]:
        """Ids of parts that begin and end at edges of chunks."""
        if self.held > REMEMBER_BYTES:
            self.known.clear()
            self.held = 0
        out, new = looked_up(self.known, [CHUNK.findall(x) for x in parts], self.learn)
        for chunk in new:
            if len(chunk) > LONGEST:
                self.held -= ENTRY + len(chunk) + len(self.known.pop(chunk))
        return out

    def batches(self, texts: list[str | None]) -> Iterator[tuple[int, bytes]]:
        """(row, ids) in order of rows; a long text comes in several parts, an empty one in one."""
        rows, parts, size = [], [], 0
        for row, text in enumerate(texts):
            for part in slabs(text or ""):
                if parts and size + len(part) > AT_ONCE:
                    yield from zip(rows, self.encoded(parts), strict=True)
                    rows, parts, size = [], [], 0
                rows.append(row)
                parts.append(part)
                size += len(part)
        yield from zip(rows, self.encoded(parts), strict=True)

    def encode(self, text: str | None) -> list[int]:
        return np.frombuffer(b"".join(x for _, x in self.batches([text])), "<u4").tolist()

    def decode(self, ids: list[int] | None) -> bytes:
        return b"".join(map(self.tokens.__getitem__, ids or ()))


def sent(df: DataFrame, path: str | None):
    """The vocabulary, of fixed size, once for each worker; what a worker builds from it lives and goes with its copy."""
    return df.sparkSession.sparkContext.broadcast({"ranks": load_ranks(path or _tokenizer_assets.path(RANKS))})


def on_worker(shared) -> SegmentTreeBpe:
    held = shared.value
    if "bpe" not in held:
        held["bpe"] = SegmentTreeBpe(ranks=held["ranks"])
    return held["bpe"]


def encode(df: DataFrame, text: str = "text", out: str = "ids", path: str | None = None) -> DataFrame:
    """Adds an array of ids (in place of a column of that name)."""
    df = df.drop(out)
    shared = sent(df, path)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = on_worker(shared)
        for batch in batches:
            ids = pa.array([bpe.encode(x) for x in batch.column(text).to_pylist()], pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([*batch.columns, ids], names=[*batch.schema.names, out])

    return df.mapInArrow(run, extended(df.schema, f"`{out}` array<int>"))


def decode(df: DataFrame, ids: str = "ids", out: str = "bytes", path: str | None = None) -> DataFrame:
    """Adds the bytes of an array of ids (in place of a column of that name)."""
    df = df.drop(out)
    shared = sent(df, path)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = on_worker(shared)
        for batch in batches:
            data = pa.array([bpe.decode(x) for x in batch.column(ids).to_pylist()], pa.binary())
            yield pa.RecordBatch.from_arrays([*batch.columns, data], names=[*batch.schema.names, out])

    return df.mapInArrow(run, extended(df.schema, f"`{out}` binary"))


def digests(docs: DataFrame, path: str | None = None) -> DataFrame:
    """Encodes and decodes in one pass and keeps digests only, so that no id array crosses into the JVM."""
    shared = sent(docs, path)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = on_worker(shared)
        for batch in batches:
            counts, listed, decoded = [0] * batch.num_rows, [hashlib.sha256() for _ in range(batch.num_rows)], [hashlib.sha256() for _ in range(batch.num_rows)]
            for row, packed in bpe.batches(batch.column("text").to_pylist()):
                if packed:
                    ids = np.frombuffer(packed, "<u4").tolist()
                    listed[row].update(("," if counts[row] else "").encode() + ",".join(map(bpe.names.__getitem__, ids)).encode())
                    decoded[row].update(bpe.decode(ids))
                    counts[row] += len(ids)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(counts, pa.int64()), pa.array([x.hexdigest() for x in listed], pa.string()), pa.array([x.hexdigest() for x in decoded], pa.string())], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def op2_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(table(spark, sf_dir, "documents"))
