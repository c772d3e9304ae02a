"""Operator 3: Jaccard join on word shingles by universe partition.

A document is the set of hashes of its 5-word shingles; equal sets are one node, known by a 64-bit hash of the set. Two sets of
sizes x, y with Jaccard >= 3/4 differ in at most (x + y) // 7 tokens. In each size band tokens are cut by hash into m segments. If
the pair differs in H tokens, H + 1 units of cover find it: a segment indexed by its subset covers one unit (equal subsets),
a segment indexed by its subset and its one-deletion neighbours covers two (subsets at distance one). Per band the
allocation of the two kinds minimises postings plus the expected cost of unselective segments. Empty segments index nothing;
what a node has beyond its need is its spare. A node with no spare also indexes empty segments, in a space of such nodes only.

Postings meet by signature. Each bucket proposes (node, smallest node); proposals are pruned by parity sketches (a lower bound
of the difference, so nothing is lost) and verified on the full sets. Buckets of three or more nodes whose members are not yet in
one component then propose pairs across components: all at once if they are no more than its components, else first the nearest of each
component, then all. For this, buckets with the same smallest node are united, so that copies which share many signatures meet once. A bucket of more than HEAVY nodes proposes further stars before that, and
keeps only members whose spare its kind of bucket has used up: any other member meets its partners in a lighter bucket. So
components are complete; links inside a component are not all tested.

Hashes of shingles and sets have 64 bits; equal hashes count as equal shingles and sets. A posting travels with the lowest SIG_BYTES
of its signature, and the number of its bucket, one for each partition, comes from the others: two signatures taken for one only make
a bucket of more nodes. Null and empty texts have an empty set and link with
nothing (component: the own doc_id). Rows that repeat a doc_id are one node each by content; null doc_ids stay out of minima.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import components, partitions, table
from .common import stored as _stored

#: The shuffle files of a step go with it.
stored = partial(_stored, free=True)

WORDS = 5
#: Similarity of at least 3 / 4; (x + y) // 7 differing tokens at most.
UP, DOWN = 3, 4
#: Members of a bucket that meet in one task; a bucket of more is heavy: stars first, then only members without spare cover.
BLOCK = HEAVY = 2048
STAR_ROUNDS = 1
#: Rounds in which each component of a bucket proposes its nearest pair, before all pairs across components are proposed.
NEAREST_ROUNDS = 2
CHUNK_BYTES = 4 << 20
#: Bytes of a signature that travel; the bucket comes from the bits above them.
SIG_BYTES = 5
#: Postings that an extracting task holds, and rows of them that go to a worker at once (a row has a bucket's share of a flush).
FLUSH, ROWS_AT_ONCE = 500_000, 100
#: Needed-document lists up to this many rows are sent to every task; beyond it the join shuffles.
SMALL = 500_000

U = np.uint64
BASE = 0x9E3779B97F4A7C15
MASK = (1 << 64) - 1
_rng = np.random.Generator(np.random.PCG64(20240101))
BYTES = _rng.integers(0, 1 << 63, 256, dtype=np.int64).astype(U) * U(2) + U(1)
PLACES = _rng.integers(0, 1 << 63, WORDS + 1, dtype=np.int64).astype(U) * U(2) + U(1)
IS_WORD = np.ones(256, bool)
IS_WORD[[9, 10, 11, 12, 13, 32]] = False
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> U(30))) * U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U(27))) * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


_powers: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """BASE ** i and its inverse modulo 2 ** 64 for i < n; the largest table so far is kept."""
    held = _powers.get(0)
    if held is None or len(held[0]) < n:
        size = 1 << max(16, (n - 1).bit_length())
        inverse = pow(BASE, -1, 1 << 64)
        held = _powers[0] = tuple(np.concatenate([np.ones(1, U), np.cumprod(np.full(size - 1, b, U))]) for b in (BASE, inverse))
    return held


def word_hashes(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words of texts that lie one after another in `data`, and the number of words of each text."""
    n = len(data)
    if n == 0:
        return np.zeros(0, U), np.zeros(len(offsets) - 1, np.int64)
    inside = IS_WORD[data]
    begins, ends = inside.copy(), inside.copy()
    begins[1:] &= ~inside[:-1]
    ends[:-1] &= ~inside[1:]
    cuts = offsets[(offsets > 0) & (offsets < n)]
    begins[cuts] |= inside[cuts]
    ends[cuts - 1] |= inside[cuts - 1]
    first, last = np.flatnonzero(begins), np.flatnonzero(ends) + 1
    up, down = powers(n)
    sums = np.zeros(n + 1, U)
    np.cumsum(BYTES[LOWER[data]] * up[:n], out=sums[1:])
    hashes = mix((sums[last] - sums[first]) * down[first] + (last - first).astype(U) * U(0xD6E8FEB86659FD93))
    return hashes, np.diff(np.searchsorted(first, offsets))


def shingle_sets(data: np.ndarray, offsets: np.ndarray) -> Iterator[np.ndarray]:
    """The sorted distinct shingle hashes of each text."""
    words, counts = word_hashes(data, offsets)
    whole = len(words) - WORDS + 1
    if whole > 0:
        runs = np.zeros(whole, U)
        for k in range(WORDS):
            runs += words[k : k + whole] * PLACES[k]
        runs = mix(runs)
    at = 0
    for n in counts.tolist():
        if n >= WORDS:
            x = np.sort(runs[at : at + n - WORDS + 1])
            yield x[np.concatenate([[True], x[1:] != x[:-1]])]
        elif n:
            yield mix((words[at : at + n] * PLACES[:n]).sum(dtype=U, keepdims=True) + np.array([n], U) * PLACES[WORDS:])
        else:
            yield np.zeros(0, U)
        at += n


def texts_of(column: pa.Array) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets) of runs of rows of about CHUNK_BYTES; null texts have no bytes."""
    column = column.cast(pa.large_binary()).fill_null(b"")
    if not len(column):
        return
    ends = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(column.buffers()[2] or b"", np.uint8)
    i = 0
    while i < len(column):
        j = max(i + 1, int(np.searchsorted(ends, ends[i] + CHUNK_BYTES, side="right")) - 1)
        yield i, j, data[ends[i] : ends[j]], ends[i : j + 1] - ends[i]
        i = j


def band_edges(limit: int = 1 << 40) -> np.ndarray:
    """First sizes of the bands; sets of one or two tokens link with equal sets only."""
    edges = [3]
    while edges[-1] < limit:
        edges.append(max(edges[-1] + 2, edges[-1] * 3 // 2))
    return np.array(edges, np.int64)


EDGES = band_edges()


def allocation(band: int) -> tuple[int, int]:
    """Segments of the band, and how many of them (the first ones) index one-deletion neighbours as well."""
    most = int(EDGES[band + 1]) - 1
    need = 2 * most // 7 + 1
    size = (int(EDGES[band]) + most) / 2
    best = None
    for share in np.linspace(0, 1, 11):
        # units wanted: the need, what empty segments lose at the upper end of the band, and three deviations of that
        m = max(1, int(np.ceil(need / (1 + share))))
        for _ in range(4):
            empty = m * np.exp(-most / m)
            m = max(1, int(np.ceil((need + (empty + 3 * np.sqrt(empty)) * (1 + share)) / (1 + share))))
        a = int(round(m * share))
        while m + a < need:
            a = min(m, a + 1)
            m += m + a < need
        load = size / m
        postings = (m - a) + a * (1 + load)
        # a segment of one token or two is shared by whoever shares a passage
        unselective = (m - a) * np.exp(-load) * (1 + load) + a * np.exp(-load) * (1 + load + load**2 / 2)
        if best is None or postings + 2 * unselective < best[0]:
            best = (postings + 2 * unselective, m, a)
    return best[1], best[2]


_allocations: dict[int, tuple[int, int]] = {}


def allocated(band: int) -> tuple[int, int]:
    if band not in _allocations:
        _allocations[band] = allocation(band)
    return _allocations[band]


def bands_of(n: int) -> list[int]:
    """The band of a size, and the next one if a partner can lie there."""
    if n < 3:
        return []
    band = int(np.searchsorted(EDGES, n, side="right")) - 1
    return [band, band + 1] if n * DOWN // UP >= EDGES[band + 1] else [band]


def postings(tokens: np.ndarray, band: int) -> tuple[np.ndarray, int]:
    """Signatures of a set in a band, and its spare units; a set without spare (below zero) has those of empty segments too."""
    m, a = allocated(band)
    n = len(tokens)
    segment = ((tokens >> U(32)) * U(m)) >> U(32)  # grows with the token, so segments are runs
    first = np.concatenate([[0], np.flatnonzero(segment[1:] != segment[:-1]) + 1])
    ids = segment[first]
    values = mix(tokens ^ U(0xA0761D6478BD642F))
    sums = np.add.reduceat(values, first)
    sizes = np.diff(np.append(first, n))
    salt = mix(ids + U(((band + 1) << 40) & MASK))
    wide = ids < U(a)
    units = int((1 + (wide & (sizes > 1))).sum())
    need = (n + min(int(EDGES[band + 1]) - 1, n * DOWN // UP)) // 7 + 1
    # the lowest bit says how many units the signature covers, less one
    found = [mix(sums + salt) & ~U(1) | wide.astype(U)]
    if a:
        run = np.repeat(np.arange(len(first)), sizes)
        keep = (wide & (sizes > 1))[run]
        found.append(mix((sums[run] - values)[keep] + salt[run][keep]) | U(1))
    if units < need:
        alone = U(0xE7037ED1A0B428DB)
        empty = np.setdiff1d(np.arange(m, dtype=U), ids)
        all_salts = mix(empty + U(((band + 1) << 40) & MASK))
        single = wide & (sizes == 1)
        found += [mix(all_salts ^ alone), mix(salt[single] ^ alone)]
    return np.concatenate(found), units - need


def sketch_of(tokens: np.ndarray) -> np.ndarray:
    """One parity bit for each of p parts of the universe, p a power of two of at least the size."""
    p = max(64, 1 << (len(tokens) - 1).bit_length()) if len(tokens) else 64
    return np.packbits((np.bincount((mix(tokens + U(77)) & U(p - 1)).astype(np.int64), minlength=p) & 1).astype(np.uint8))


def folded(sketch: np.ndarray, size: int) -> np.ndarray:
    """A sketch of fewer parts: parities of parts that fall together."""
    while len(sketch) > size:
        half = len(sketch) // 2
        sketch = sketch[:half] ^ sketch[half:]
    return sketch


def differ(a: bytes, b: bytes) -> int:
    """At least so many tokens are in one set only."""
    x, y = np.frombuffer(a, np.uint8), np.frombuffer(b, np.uint8)
    size = min(len(x), len(y))
    return int(np.bitwise_count(folded(x, size) ^ folded(y, size)).sum())


#: kind 0: a document (doc_id, node, size, spare in its bands, sketch, hash of the text); 1: postings for a bucket; 2: a proposed pair; 3: a member of an open bucket (bucket, node, units, size, smallest node).
ROWS = "kind int, bucket int, a long, b long, c long, d int, e int, x binary, y binary, f long"
NAMES = [r.split()[0] for r in ROWS.split(", ")]
KINDS = [pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.binary(), pa.binary(), pa.int64()]


def rows_of(**columns) -> pa.RecordBatch:
    n = len(next(iter(columns.values())))
    return pa.RecordBatch.from_arrays([pa.array(columns[k], t) if k in columns else pa.nulls(n, t) for k, t in zip(NAMES, KINDS, strict=True)], names=NAMES)


def node_of(tokens: np.ndarray) -> int | None:
    return int(mix(mix(tokens).sum(dtype=U, keepdims=True) + U(len(tokens))).view(np.int64)[0]) if len(tokens) else None


def text_key(data: np.ndarray) -> int:
    """What F.xxhash64 gives for the text."""
    found = xxhash.xxh64_intdigest(data.tobytes(), seed=42)
    return found - (1 << 64) if found >> 63 else found


def extract(buckets: int):
    """documents -> rows of kinds 0 and 1."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, int]] = []
        count = 0

        def flush() -> pa.RecordBatch:
            sigs = np.concatenate([x for x, _ in held])
            nodes = np.repeat(np.array([x for _, x in held], np.int64), [len(x) for x, _ in held])
            to = ((sigs >> U(8 * SIG_BYTES)) * U(buckets)) >> U(64 - 8 * SIG_BYTES)
            order = np.argsort(to, kind="stable")
            sigs, nodes, to = sigs[order], nodes[order], to[order]
            edges = np.concatenate([[0], np.flatnonzero(to[1:] != to[:-1]) + 1, [len(to)]])
            spans = list(zip(edges[:-1], edges[1:], strict=True))
            sent = sigs.view(np.uint8).reshape(-1, 8)[:, :SIG_BYTES]
            return rows_of(kind=[1] * len(spans), bucket=to[edges[:-1]].astype(np.int32), x=[sent[i:j].tobytes() for i, j in spans], y=[nodes[i:j].tobytes() for i, j in spans])

        for batch in batches:
            ids = batch.column("doc_id").to_pylist()
            for i, j, data, offsets in texts_of(batch.column("text")):
                columns: list[list] = [[] for _ in range(7)]
                seen = set()
                for doc_id, tokens, p, q in zip(ids[i:j], shingle_sets(data, offsets), offsets[:-1], offsets[1:], strict=True):
                    n = len(tokens)
                    node = node_of(tokens)
                    spares, where = [None, None], bands_of(n)
                    for k, band in enumerate(where):
                        sigs, spares[k] = postings(tokens, band)
                        if node not in seen:
                            held.append((sigs, node))
                            count += len(sigs)
                    seen.add(node)
                    for column, value in zip(columns, (doc_id, node, n, *spares, sketch_of(tokens).tobytes() if where else None, text_key(data[p:q])), strict=True):
                        column.append(value)
                    if count >= FLUSH:
                        yield flush()
                        held, count = [], 0
                a, b, c, d, e, x, f = columns
                yield rows_of(kind=[0] * len(a), bucket=[(v or 0) % buckets for v in b], a=a, b=b, c=c, d=d, e=e, x=x, f=f)
        if held:
            yield flush()

    return run


def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of kinds 0 and 1 by bucket -> kinds 0, 2 and 3. A partition's postings are a bounded share of all."""
    sigs, nodes = [], []
    for batch in batches:
        kind = batch.column("kind").to_numpy()
        if len(docs := np.flatnonzero(kind == 0)):
            yield batch.take(pa.array(docs))
        for i in np.flatnonzero(kind == 1):
            sent = np.frombuffer(batch.column("x")[i].as_py(), np.uint8).reshape(-1, SIG_BYTES)
            whole = np.zeros((len(sent), 8), np.uint8)
            whole[:, :SIG_BYTES] = sent
            sigs.append(whole.view(U)[:, 0] | U(batch.column("bucket")[i].as_py() << 8 * SIG_BYTES))
            nodes.append(np.frombuffer(batch.column("y")[i].as_py(), np.int64))
    if not sigs:
        return
    sig, node = np.concatenate(sigs), np.concatenate(nodes)
    del sigs, nodes
    # only signatures that occur twice or more go on
    order = np.argsort(sig)
    sig, node = sig[order], node[order]
    same = sig[1:] == sig[:-1]
    shared = np.concatenate([[False], same]) | np.concatenate([same, [False]])
    sig, node = sig[shared], node[shared]
    order = np.lexsort((node, sig))
    sig, node = sig[order], node[order]
    fresh = np.ones(len(sig), bool)
    fresh[1:] = (sig[1:] != sig[:-1]) | (node[1:] != node[:-1])
    sig, node = sig[fresh], node[fresh]
    if not len(sig):
        return
    first = np.concatenate([[0], np.flatnonzero(sig[1:] != sig[:-1]) + 1])
    sizes = np.diff(np.append(first, len(sig)))
    low = np.repeat(node[first], sizes)
    star = node != low
    pairs = np.unique(np.stack([node[star], low[star]], axis=1), axis=0)
    for k in range(0, len(pairs), 50_000):
        part = pairs[k : k + 50_000]
        yield rows_of(kind=np.full(len(part), 2, np.int32), a=part[:, 0], b=part[:, 1])
    # buckets with the same members are one, with the units that they cover
    big = np.flatnonzero(sizes > 2)
    if not len(big):
        return
    names = np.add.reduceat(mix(node.view(U) ^ U(0x5851F42D4C957F2D)), first)[big] + sizes[big].astype(U)
    names, at, inverse = np.unique(names, return_index=True, return_inverse=True)
    units = np.zeros(len(names), np.int64)
    np.add.at(units, inverse, 1 + (sig[first][big] & U(1)).astype(np.int64))
    for name, g, n in zip(names.view(np.int64), big[at], units, strict=True):
        members = node[first[g] : first[g] + sizes[g]]
        for k in range(0, len(members), 50_000):
            part = members[k : k + 50_000]
            yield rows_of(kind=np.full(len(part), 3, np.int32), a=np.full(len(part), name), b=part, c=np.full(len(part), n), d=np.full(len(part), len(members), np.int32), f=np.full(len(part), members[0]))


def full_sets(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """(node, tokens) for the nodes (doc_id, node) wanted. A doc_id, or none, may stand for several texts: each text names its own node."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, _, data, offsets in texts_of(batch.column("text")):
                sets = list(shingle_sets(data, offsets))
                yield pa.RecordBatch.from_arrays([pa.array([node_of(x) for x in sets], pa.int64()), pa.array([x.tobytes() for x in sets], pa.binary())], names=["node", "tokens"])

    few = wanted.count() <= SMALL
    ids = wanted.select(F.col("doc_id").alias("id")).distinct()
    texts = docs.select("doc_id", "text").join(F.broadcast(ids) if few else ids, F.col("doc_id").eqNullSafe(F.col("id")), "left_semi")
    nodes = wanted.select("node")
    return texts.select("text").mapInArrow(run, "node long, tokens binary").join(F.broadcast(nodes) if few else nodes, "node", "left_semi").dropDuplicates(["node"])


def near(pairs: DataFrame, nodes: DataFrame) -> DataFrame:
    """Pairs (a, b) that sizes and sketches allow."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            na, nb = batch.column("na").to_numpy(), batch.column("nb").to_numpy()
            fits = (np.minimum(na, nb) * DOWN >= np.maximum(na, nb) * UP).nonzero()[0]
            keep = [i for i in fits if differ(batch.column("sa")[i].as_py(), batch.column("sb")[i].as_py()) <= (na[i] + nb[i]) // 7]
            yield batch.select(["a", "b"]).take(pa.array(keep, pa.int64()))

    of = lambda k: nodes.select(F.col("node").alias(k), F.col("n").alias(f"n{k}"), F.col("sketch").alias(f"s{k}"))
    joined = pairs.join(of("a"), "a").join(of("b"), "b").select("a", "b", "na", "nb", "sa", "sb")
    return joined.mapInArrow(run, "a long, b long")


def across(rest: DataFrame, nodes: DataFrame, parts: int, nearest: bool = False) -> DataFrame:
    """Pairs (a, b) of members of a bucket that lie in two components and that sizes and sketches allow. If nearest, a bucket with more of
    them than components gives only that of least sketch distance out of each component, which unites most of them with few pairs
    before all are asked for, and a row (bucket) says that it has more to ask.

    Buckets of more than BLOCK members are cut into blocks whose pairs are tasks, so no task holds a whole bucket. A member carries the
    list of its buckets (never longer than its own signatures), so that a pair comes out of the smallest that it shares only."""
    lists = rest.groupBy("node").agg(F.collect_list("bucket").alias("held"))
    sizes = rest.groupBy("bucket").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("blocks"), F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo <> hi").select("bucket", "blocks")
    cut = rest.select("bucket", "node", "root").join(sizes, "bucket").withColumn("block", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
    other = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))
    dealt = cut.withColumn("other", other).select(F.xxhash64("bucket", F.least("block", "other"), F.greatest("block", "other")).alias("task"), (F.col("block") <= F.col("other")).cast("int").alias("side"), (F.col("block") == F.col("other")).alias("alone"), "node", "root", "bucket")
    rows = dealt.join(nodes.select("node", "n", "sketch").join(lists, "node"), "node").repartition(parts, "task").sortWithinPartitions("task")

    def pairs(group: dict[str, list]) -> tuple[list[tuple[int, int]], bool]:
        n, node, root = (np.array(group[k], np.int64) for k in ("n", "node", "root"))
        alone, side = group["alone"][0], np.array(group["side"])
        sketches, held, here = [np.frombuffer(x, np.uint8) for x in group["sketch"]], [set(x) for x in group["held"]], group["bucket"][0]
        lengths = np.array([len(x) for x in sketches])
        found, best, close_ones, most = [], {}, 0, len(np.unique(root))
        for size in np.unique(lengths):
            mine, rest = np.flatnonzero(lengths == size), np.flatnonzero((lengths == size) | (lengths == 2 * size))
            x, y = (np.stack([folded(sketches[i], size) for i in rows]) for rows in (mine, rest))
            for k, i in enumerate(mine):
                fits = (root[rest] != root[i]) & ((rest > i) | (lengths[rest] > size)) & (np.minimum(n[rest], n[i]) * DOWN >= np.maximum(n[rest], n[i]) * UP)
                if not alone:
                    fits &= side[rest] != side[i]
                if (some := np.flatnonzero(fits)).size:
                    gap = np.bitwise_count(y[some] ^ x[k]).sum(axis=1, dtype=np.int64)
                    close = gap <= (n[rest[some]] + n[i]) // 7
                    some, gap = rest[some[close]], gap[close]
                    close_ones += len(some)
                    if not nearest or close_ones <= most:
                        found += [(max(node[i], node[j]), min(node[i], node[j])) for j in some.tolist() if min(held[i] & held[j]) == here]
                    if nearest and len(some):
                        # ties by node, so that all buckets choose alike
                        for j, g in zip(some.tolist(), gap.tolist(), strict=True):
                            pair = (g, max(node[i], node[j]), min(node[i], node[j]))
                            for r in (root[i], root[j]):
                                if r not in best or pair < best[r]:
                                    best[r] = pair
        more = nearest and close_ones > most
        return list({(a, b) for _, a, b in best.values()}) if more else found, more

    def ask(group: dict[str, list], out: set, waiting: set) -> None:
        found, more = pairs(group)
        out.update(found)
        if more:
            waiting.add(group["bucket"][0])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ("side", "alone", "node", "root", "n", "sketch", "held", "bucket")
        held, task, out, waiting = {k: [] for k in names}, None, set(), set()
        for batch in batches:
            tasks = batch.column("task").to_numpy()
            columns = {k: batch.column(k).to_pylist() for k in names}
            edges = [0, *(np.flatnonzero(tasks[1:] != tasks[:-1]) + 1).tolist(), len(tasks)]
            for i, j in zip(edges[:-1], edges[1:], strict=True):
                if i == j:
                    continue
                if tasks[i] != task and held["node"]:
                    ask(held, out, waiting)
                    held = {k: [] for k in names}
                task = tasks[i]
                for k in names:
                    held[k] += columns[k][i:j]
            if len(out) > 100_000:
                yield of(out)
                out = set()
        if held["node"]:
            ask(held, out, waiting)
        if out:
            yield of(out)
        if waiting:
            none = pa.nulls(len(waiting), pa.int64())
            yield pa.RecordBatch.from_arrays([none, none, pa.array(sorted(waiting), pa.int64())], names=["a", "b", "bucket"])

    def of(found: set) -> pa.RecordBatch:
        a, b = np.array(sorted(found), np.int64).T
        return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b), pa.nulls(len(a), pa.int64())], names=["a", "b", "bucket"])

    return rows.select("task", "side", "alone", "node", "root", "n", "sketch", "held", "bucket").mapInArrow(run, "a long, b long, bucket long")


def verified(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """Pairs whose full sets are similar enough."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for i in range(batch.num_rows):
                x, y = (np.frombuffer(batch.column(c)[i].as_buffer(), U) for c in ("ta", "tb"))
                both = np.concatenate([x, y])
                both.sort(kind="stable")
                common = int((both[1:] == both[:-1]).sum())
                if common * DOWN >= UP * (len(x) + len(y) - common):
                    keep.append(i)
            yield batch.select(["a", "b"]).take(pa.array(keep, pa.int64()))

    of = lambda k: sets.select(F.col("node").alias(k), F.col("tokens").alias(f"t{k}"))
    return pairs.join(of("a"), "a").join(of("b"), "b").select("a", "b", "ta", "tb").mapInArrow(run, "a long, b long")


def join(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(doc_id, node, n, key) for every row, key being the hash of its text, and (node, root) for every node with a link."""
    spark = docs.sparkSession
    docs = docs.select("doc_id", "text")
    parts = partitions(spark)
    found = docs.mapInArrow(extract(parts), ROWS).repartitionById(parts, "bucket").mapInArrow(meet, ROWS)
    found = stored(found, "join-met", ROWS_AT_ONCE)
    members = found.where("kind = 0").select(F.col("a").alias("doc_id"), F.col("b").alias("node"), F.col("c").alias("n"), F.col("d").alias("own"), F.col("e").alias("next"), F.col("x").alias("sketch"), F.col("f").alias("key"))
    nodes = stored(members.where("node is not null and sketch is not null").groupBy("node").agg(F.min("doc_id").alias("doc_id"), F.first("n").alias("n"), F.first("sketch").alias("sketch"), F.least(F.first("own"), F.coalesce(F.first("next"), F.first("own"))).alias("spare")), "join-nodes")
    heavy_buckets = stored(found.where(F.col("kind") == 3).where(F.col("d") > HEAVY).groupBy(F.col("a").alias("bucket"), F.col("b").alias("node")).agg(F.sum("c").alias("units")), "join-open")
    tested: list[DataFrame] = []
    links: list[DataFrame] = []
    roots = None

    def test(pairs: DataFrame, near_already: bool = False) -> None:
        pairs = pairs.distinct()
        for old in tested:
            pairs = pairs.join(old, ["a", "b"], "left_anti")
        pairs = stored(pairs, "join-pairs")
        tested.append(pairs)
        close = pairs if near_already else stored(near(pairs, nodes), "join-near")
        ends = close.select(F.col("a").alias("node")).union(close.select(F.col("b").alias("node"))).distinct()
        sets = full_sets(docs, nodes.join(ends, "node", "left_semi").select("doc_id", "node"))
        links.append(stored(verified(close, sets), "join-links", 50))

    def all_links() -> DataFrame:
        out = links[0]
        for x in links[1:]:
            out = out.unionByName(x)
        return out

    def rooted(buckets: DataFrame) -> DataFrame:
        return buckets.join(roots.withColumnRenamed("root", "_root"), "node", "left").withColumn("root", F.coalesce("_root", "node")).drop("_root")

    def heavy_rest() -> DataFrame:
        """Of heavy buckets that hold more than one component the members whose cover heavy buckets have used up, if they lie in two."""
        heavy = rooted(heavy_buckets)
        mixed = heavy.groupBy("bucket").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo <> hi").select("bucket")
        heavy = stored(heavy.join(mixed, "bucket", "left_semi"), "join-mixed")
        lost = heavy.groupBy("node").agg(F.sum("units").alias("lost"), F.first("root").alias("root")).join(nodes.select("node", "spare"), "node")
        short = stored(lost.where(F.col("lost") > F.col("spare")).select("node", "root"), "join-short")
        # components stand for their members until few buckets are left
        held = heavy.groupBy("bucket", "root").agg(F.count("*").alias("n")).join(short.select("root").distinct(), "root", "left_semi")
        needed = held.groupBy("bucket").agg(F.count("*").alias("n")).where("n > 1").select("bucket")
        return stored(heavy.join(needed, "bucket", "left_semi").join(short.select("node"), "node", "left_semi").select(*heavy.columns), "join-heavy")

    test(found.where("kind = 2").select("a", "b"))
    roots = stored(components(all_links(), "join"), "join-roots")
    # buckets with the same smallest node are one from here on: each member once, not once for each signature it shares with that node
    rest = found.where(F.col("kind") == 3).where(F.col("d") <= HEAVY).select(F.col("f").alias("bucket"), F.col("b").alias("node")).distinct()
    if heavy_buckets.isEmpty():
        rest = rooted(rest)
    else:
        for _ in range(STAR_ROUNDS):
            big = heavy_rest()
            # the next hub of a heavy bucket: its smallest node outside the component of its smallest node
            lead = big.groupBy("bucket").agg(F.min_by("root", "node").alias("lead"))
            hub = big.join(lead, "bucket").where("root <> lead").groupBy("bucket").agg(F.min("node").alias("hub"), F.min_by("root", "node").alias("hub_root"))
            test(big.join(hub, "bucket").where("root <> hub_root").select(F.greatest("node", "hub").alias("a"), F.least("node", "hub").alias("b")))
            if links[-1].isEmpty():
                break
            roots = stored(components(all_links(), "join"), "join-roots")
        big = heavy_rest()
        rest = rooted(rest).select("bucket", "node", "root").unionByName(big.select("bucket", "node", "root"))
    rest = stored(rest, "join-rest")
    for k in range(NEAREST_ROUNDS + 1):
        nearest = k < NEAREST_ROUNDS and not (k and links[-1].isEmpty())
        asked = stored(across(rest, nodes, parts, nearest), "join-asked")
        test(asked.where("bucket is null").select("a", "b"), near_already=True)
        # the others have asked for all their pairs
        rest = rest.join(asked.where("bucket is not null").select("bucket").distinct(), "bucket", "left_semi").select("bucket", "node")
        if not nearest or rest.isEmpty():
            break
        roots = stored(components(all_links(), "join"), "join-roots")
        rest = stored(rooted(rest), "join-rest")
    return members.select("doc_id", "node", "n", "key"), stored(components(all_links(), "join"), "join-roots")


def op3_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return grouped(table(spark, sf_dir, "documents")).drop("node")


def grouped(docs: DataFrame) -> DataFrame:
    """(doc_id, n_shingles, component_id, node) for every row; node stands for the row's shingle set."""
    members, roots = join(docs)
    rooted = members.join(roots, "node", "left").select("doc_id", "node", F.col("n").alias("n_shingles"), F.coalesce("root", "node").alias("root"))
    lowest = rooted.where("root is not null").groupBy("root").agg(F.min("doc_id").alias("low"))
    return rooted.join(lowest, "root", "left").select("doc_id", "n_shingles", F.coalesce("low", "doc_id").alias("component_id"), "node")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: of each component one document stays, that with the smallest (doc_id, node). Rows are told by doc_id and text, so
    that another text under the same doc_id stays; of rows that repeat the kept document's shingles under its doc_id one stays. Rows
    without words and rows without a doc_id stay."""
    members, roots = join(docs)
    sets = members.where("node is not null and doc_id is not null").join(roots, "node", "left").select("doc_id", "key", "node", F.coalesce("root", "node").alias("root"))
    place = F.struct("doc_id", "node")
    several = sets.groupBy("root").agg(F.min(place).alias("keep"), F.count("*").alias("n")).where("n > 1").drop("n")
    texts = sets.join(several, "root").groupBy("doc_id", "node", "key").agg(F.first("keep").alias("keep"), F.count("*").alias("n"))
    same = F.count("*").over(Window.partitionBy("doc_id", "node")) + F.max("n").over(Window.partitionBy("doc_id", "node"))
    texts = texts.withColumn("again", same > 2).withColumn("stays", place == F.col("keep"))
    marked = stored(texts.where("again or not stays").select(F.col("doc_id").alias("_id"), F.col("key").alias("_key"), F.col("node").alias("_node"), "stays"), "join-marked")
    whole = docs.select(F.struct("*").alias("row"))  # one name, so that no column of docs can clash
    joined = whole.join(marked, (F.col("row.doc_id") == F.col("_id")) & (F.xxhash64("row.text") == F.col("_key")), "left")
    single = joined.where("stays").groupBy("_id", "_node").agg(F.min_by("row", "_key").alias("row")).select("row")
    kept = joined.where("stays is null").select("row").unionByName(single)
    return kept.select(*(F.col("row").getField(c).alias(c) for c in docs.columns))
