import collections
import gzip
import hashlib
import itertools
import random

import numpy as np
import pyarrow.fs as pafs

from helpers import corpus, docs
from linestate.llm import embedding_dedup, toxicity, warc
from linestate.llm.common import components, work_dir


def test_components_of_chains_stars_and_ties(spark):
    rng = random.Random(4)
    edges = [(i, i + 1) for i in range(60)] + [(100, 100 + i) for i in range(1, 40)] + [(rng.randrange(200, 260), rng.randrange(200, 260)) for _ in range(40)] + [(5, 5), (7, 6), (6, 7)]
    parent = {x: x for e in edges for x in e}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        a, b = root(a), root(b)
        parent[max(a, b)] = min(a, b)
    expect = {x: root(x) for x in parent if sum(root(y) == root(x) for y in parent) > 1}
    for local in (1_000_000, 40):  # one part, and several that go on with stars
        got = {r.node: r.root for r in components(spark.createDataFrame(edges, "a long, b long"), "test", local_edges=local).collect()}
        assert got == expect
    assert components(spark.createDataFrame([], "a long, b long"), "test").count() == 0


def vectors():
    rng = np.random.default_rng(2)
    rows = []
    for label in (0, 1):
        centre = rng.normal(size=8)
        for k in range(140):
            v = rng.normal(size=8) if k % 2 else centre + rng.normal(size=8) * 0.12
            rows.append((len(rows), [float(np.float32(x)) for x in v], label))
    rows += [(len(rows) + k, rows[0][1], 0) for k in range(5)]
    n = len(rows)
    rows += [(n, rows[0][1], None), (n + 1, None, 0), (n + 2, [0.0] * 8, 0), (n + 3, [float("nan")] + [1.0] * 7, 0), (n + 4, [None] + [1.0] * 7, 0), (n + 5, [], 0), (n + 6, rows[0][1][:7], 0), (n + 7, [float("inf")] * 8, 1), (n + 8, [2 * x for x in rows[0][1]], 0)]
    return rows


def plain_vectors(rows):
    ok = lambda v: v is not None and len(v) > 0 and all(x is not None and np.isfinite(x) for x in v) and any(v)
    n, parent = collections.Counter(), {i: i for i, *_ in rows}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for (i, v, a), (j, w, b) in itertools.combinations(rows, 2):
        if a is not None and a == b and ok(v) and ok(w) and len(v) == len(w):
            x, y = np.array(v), np.array(w)
            if x @ y / (np.linalg.norm(x) * np.linalg.norm(y)) >= 0.98:
                n[i] += 1
                n[j] += 1
                a_, b_ = root(i), root(j)
                parent[max(a_, b_)] = min(a_, b_)
    return {i: (n[i], root(i), root(i) == i) for i, *_ in rows}


def test_embedding_dedup(spark):
    rows = vectors()
    table = spark.createDataFrame([(*r, "x", 1) for r in rows], "vec_id long, embedding array<float>, label int, point string, n int")
    for cell in (2048, 24):  # one block a label, and many cells and blocks
        got = {r.vec_id: (r.n_links, r.component_id, r.kept) for r in embedding_dedup.deduplicated(table, cell).collect()}
        assert got == plain_vectors(rows)
    assert embedding_dedup.deduplicated(table.limit(0)).count() == 0


def test_dual_traversal_counts_whole_nodes():
    rng = np.random.default_rng(0)
    x = np.concatenate([rng.normal(size=16) + rng.normal(size=(40, 16)) * 0.01 for _ in range(3)] + [rng.normal(size=(60, 16))])
    tree = embedding_dedup.CoverTree(x)
    found = embedding_dedup.DualTraversal(tree, tree, np.ones(len(x), int), np.ones(len(x), int))
    cos = (x @ x.T) / np.outer(np.linalg.norm(x, axis=1), np.linalg.norm(x, axis=1)) >= 0.98
    np.fill_diagonal(cos, False)
    assert (found.na == cos.sum(axis=1)).all() and found.whole > 0 and found.compared < len(x) ** 2
    assert sorted(tree.order) == list(range(len(x)))
    for begin, end, centre, radius, _ in tree.nodes:
        assert embedding_dedup.distances(tree.unit[tree.order[begin:end]], tree.unit[centre : centre + 1]).max() <= radius + 1e-7


def pages():
    long, other = "<p>" + "é" * 200, "<b>" + "z" * 300
    return [(5, "http://a/x", long), (3, None, long), (9, "http://b\r\nX: y", long), (4, "u", "tiny"), (6, "u", "tiny"), (7, "u", None), (8, "u", ""), (10, "u", other), (3, None, long), (None, "u", other)]


def test_warc_round_trip_and_sidecar(spark):
    table = spark.createDataFrame([(*r, 1, "d") for r in pages()], "page_id long, url string, html string, size int, digest string")
    folder = work_dir(spark, "warc-test")
    manifest = warc.write_archives(warc.classified(table), folder, archive_bytes=600)
    got = collections.Counter(tuple(r) for r in warc.read_archives(manifest, folder).collect())
    expect = collections.Counter()
    for i, _, html in pages():
        body = (html or "").encode()
        same = [j for j, _, h in pages() if (h or "").encode() == body and j is not None]
        revisit = len(body) >= 100 and len(same) + sum(j is None and (h or "").encode() == body for j, _, h in pages()) > 1 and i != min(same)
        expect[i, len(body), hashlib.sha256(body).hexdigest(), "revisit" if revisit else "response", min(same) if revisit else None] += 1
    assert got == expect
    fs, base = pafs.FileSystem.from_uri(folder)
    names = [f.path for f in fs.get_file_info(pafs.FileSelector(base))]
    assert not any(n.endswith(".whole.gz") for n in names)
    total = 0
    for archive in (n for n in names if n.endswith(".warc.gz")):
        with fs.open_input_stream(archive, compression=None) as f:
            whole = gzip.decompress(f.read())
        with fs.open_input_stream(archive.replace(".warc.gz", ".index"), compression=None) as f:
            entries = [x.split("\t") for x in f.read().decode().splitlines()]
        assert b"".join(warc.read_one(folder, archive, int(a), int(n)) for a, n, *_ in entries) == whole
        total += len(entries)
    assert total == len(pages())
    empty = warc.write_archives(warc.classified(table.limit(0)), work_dir(spark, "warc-test"))
    assert warc.read_archives(empty, folder).count() == 0


def edits(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]


def test_automaton_and_trie_against_edit_distance():
    rng = random.Random(1)
    word = lambda: "".join(rng.choice("abc") for _ in range(rng.randint(3, 8)))
    terms = {word(): rng.random() for _ in range(60)}
    trie = toxicity.TermTrie(terms)
    for w in [word() for _ in range(2000)]:
        near = [t for t in terms if len(t) >= toxicity.MIN_FUZZY and edits(w, t) <= 1]
        assert trie.fuzzy(w) == (max(near, key=lambda t: (terms[t], t)) if near else None), w


def toxic_table(spark, n=400):
    rng = random.Random(3)
    rows, labels = [], []
    for i in range(n):
        words = [f"w{rng.randrange(300)}" for _ in range(40)]
        toxic = i % 4 == 0
        if toxic:
            for at in (5, 20, 30):
                words[at] = rng.choice(["dreadfool", "vermine", "scumlord"])
        rows.append((i, " ".join(words), *corpus()[0][2:]))
        labels.append((i, 1, int(toxic)))
    return docs(spark, rows), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")


def test_toxicity_learns_and_keeps_rows(spark):
    table, labels = toxic_table(spark)
    found = {r.doc_id: r for r in toxicity.scored(table, labels).collect()}
    assert len(found) == 400 and all(0 <= r.score <= 1 for r in found.values())
    held = [r for i, r in found.items() if __import__("zlib").crc32(str(i).encode()) % 5 == 0]
    assert np.mean([r.predicted == (r.doc_id % 4 == 0) for r in held]) > 0.97
    odd = docs(spark, [(1, None, *corpus()[0][2:]), (None, "", *corpus()[0][2:]), (900, "you are vermine and a dreadfoool scumlord!", *corpus()[0][2:])])
    out = {r.doc_id: r for r in toxicity.scored(table.unionByName(odd), labels).collect()}
    assert out[900].predicted == 1 and len(out) == 402
    nobody = toxicity.scored(odd, labels.limit(0))
    assert nobody.count() == 3 and nobody.where("predicted = 1").count() == 0
    assert toxicity.scored(docs(spark, []), labels).count() == 0


def test_quotation_is_told_from_abuse():
    finder = toxicity.Finder(toxicity.TermTrie({"vermine": 3.0}))
    names = dict(zip(toxicity.FEATURES, toxicity.features('they said "vermine" again', finder), strict=True))
    assert names["quoted"] > 0 and names["exact"] == 0
    names = dict(zip(toxicity.FEATURES, toxicity.features("you vermine!", finder), strict=True))
    assert names["aimed"] > 0 and names["exact"] > 0 and names["quoted"] == 0
