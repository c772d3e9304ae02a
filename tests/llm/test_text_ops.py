import base64
import collections
import hashlib
import re
import time
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from helpers import WORD, corpus, docs, prose
from linestate.llm import byte_bpe, line_dedup, ngram_join, packing, passages, pii, quality, sharding


def by_id(df, key="doc_id"):
    out = collections.defaultdict(list)
    for r in df.collect():
        out[r[key]].append(r)
    return out


def test_quality_keeps_other_scripts(spark):
    clean = " ".join(["обычный текст о погоде и дороге который никто раньше не видел здесь", *(f"слово{k}" for k in range(30))])
    latin = " ".join(f"zzword{k}x" for k in range(40))
    found = quality.measures(docs(spark, [(1, clean, *corpus()[0][2:]), (2, latin, *corpus()[0][2:])]))
    assert {r.doc_id: r.ok for r in found.select("doc_id", (~quality.base_failed() & quality.verdict()).alias("ok")).collect()} == {1: True, 2: False}


def test_quality_measures(spark):
    found = quality.measures(docs(spark)).collect()
    assert len(found) == len(corpus())
    for r in found:
        t = r["text"] or ""
        words, lines = WORD.findall(t), [x for x in t.split("\n") if WORD.search(x)]
        windows = collections.Counter(tuple(words[i : i + 8]) for i in range(len(words) - 7))
        cover = {j for i in range(len(words) - 7) if windows[tuple(words[i : i + 8])] > 1 for j in range(i, i + 8)}
        assert (r["n_words"], r["word_chars"], r["n_dup_lines"], r["n_repeat_words"]) == (len(words), sum(map(len, words)), len(lines) - len(set(lines)), len(cover))
        assert r["n_symbols"] == len(re.findall(r"[#*$%&|<>]", t))
    assert quality.measures(docs(spark, [])).count() == 0


def test_byte_bpe_equals_library(spark):
    from linestate import _tokenizer_assets
    import tiktoken

    with open(_tokenizer_assets.path(byte_bpe.RANKS), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    coded = byte_bpe.decode(byte_bpe.encode(docs(spark))).collect()
    assert len(coded) == len(corpus())
    for r in coded:
        assert list(r["ids"]) == library.encode_ordinary(r["text"] or "") and bytes(r["bytes"]) == (r["text"] or "").encode()
    for r in byte_bpe.digests(docs(spark)).collect():
        assert re.fullmatch("[0-9a-f]{64}", r["ids_sha256"])
    bpe = byte_bpe.SegmentTreeBpe()
    for piece in (b"aaaaaaaa", b"\xff\xfe\x00", "ééééé".encode(), b" the", bytes(range(256))):
        assert bpe.merge(piece) == library._encode_bytes(piece) if not piece.isascii() else bpe.merge(piece) == library.encode_ordinary(piece.decode())


def test_packing(spark):
    from linestate import _tokenizer_assets
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(_tokenizer_assets.path(packing.VOCABULARY))
    rows = packing.pack(docs(spark), capacity=256).collect()
    expect = collections.Counter()
    for i, t, *_ in corpus():
        ids = np.array([*tokenizer.encode(t or "", add_special_tokens=False).ids, 2], "<u4")
        for at in range(0, len(ids), 256):
            part = ids[at : at + 256]
            expect[i, at, len(part), zlib.crc32(part.tobytes()), len(ids)] += 1
    assert collections.Counter((r.doc_id, r.start, r.length, r.ids_crc32, r.doc_tokens) for r in rows) == expect
    for s, own in by_id(packing.pack(docs(spark), capacity=256), "sequence_id").items():
        at = 0
        for r in sorted(own, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 256
    assert packing.pack(docs(spark, [])).count() == 0


def test_packing_plan_covers_histogram():
    rng = np.random.default_rng(5)
    histogram = collections.Counter(rng.integers(1, 257, 3000).tolist())
    packs = packing.plan(histogram, 256)
    placed = collections.Counter()
    for lengths, n in packs:
        assert sum(lengths) <= 256 and n > 0
        for x in lengths:
            placed[x] += n
    assert placed == histogram
    assert sum(n for _, n in packs) <= 1.05 * sum(k * v for k, v in histogram.items()) / 256 + 2


def test_sharding(spark):
    rows = sharding.shard(docs(spark), shards=4, cells=64).collect()
    assert len(rows) == len(corpus()) and all(r.law == "bytes" for r in rows)
    for own in by_id(sharding.shard(docs(spark), shards=4, cells=64), "shard").values():
        assert sorted(r.slot for r in own) == list(range(len(own)))
    many = [(i, f"{i % 700} " * 30, *corpus()[0][2:]) for i in range(3000)] + [(5000 + i, "hot " * 20, *corpus()[0][2:]) for i in range(1500)]
    load = collections.Counter()
    shards_of = collections.defaultdict(set)
    for r in sharding.shard(docs(spark, many), shards=8, cells=512).collect():
        load[r.shard] += r.size
        shards_of[r.text_crc32].add(r.shard)
    assert max(load.values()) <= 1.02 * min(load.values())
    assert sum(len(s) > 1 for s in shards_of.values()) <= 1  # only the hot group is cut
    assert sharding.shard(docs(spark, [])).count() == 0


def plain_line_dedup(rows):
    """(doc_id, text) pairs, distinct, in the operator's order."""
    from pyspark.sql import functions as F  # noqa: F401

    seen, out = set(), {}
    for i, t in rows:
        lines = t.split("\n")
        full = [k for k, x in enumerate(lines) if WORD.search(x)]
        gone = set()
        for k in range(len(full)):
            for span in (1, 2, 3):
                h = tuple(lines[f] for f in full[k : k + span])
                if len(h) == span and (span == 3 or sum(len(WORD.findall(x)) for x in h) > 50):
                    if h in seen:
                        gone.update(full[k : k + span])
                    seen.add(h)
        out[i] = "\n".join(x for k, x in enumerate(lines) if k not in gone)
    return out


def test_line_dedup(spark):
    found = line_dedup.deduplicated(docs(spark))
    assert found.columns == [c for c in docs(spark).columns if c != "n_lines"] + ["n_lines", "n_removed"]
    rows = [(i, t) for i, t, *_ in corpus() if i is not None and t is not None]
    expect = plain_line_dedup(sorted(set(rows)))
    got = {r.doc_id: r.text for r in found.collect() if r.doc_id is not None and r.text is not None}
    assert got == expect and found.count() == len(corpus())
    assert line_dedup.deduplicated(docs(spark, [])).count() == 0
    assert line_dedup.stage(spark, docs(spark), "").columns == docs(spark).columns


def test_line_dedup_finds_long_passages_of_few_lines(spark):
    rng = np.random.default_rng(8)
    new = lambda n: " ".join(f"v{x}" for x in rng.integers(0, 1 << 40, n))
    one, a, b, short = new(51), new(30), new(21), new(50)
    rows = [(1, f"{new(4)}\n{one}\n{new(5)}"), (2, f"{new(4)}\n{one}"), (3, one), (4, f"{a}\n{b}\n{new(3)}"), (5, f"{new(3)}\n{a}\n \n{b}"), (6, short), (7, short), (8, f"{a}\n{new(3)}\n{b}")]
    found = {r.doc_id: r for r in line_dedup.deduplicated(docs(spark, [(i, t, *corpus()[0][2:]) for i, t in rows])).collect()}
    assert {i: r.text for i, r in found.items()} == plain_line_dedup(rows)
    assert [found[i].n_removed for i in range(1, 9)] == [0, 1, 1, 0, 2, 0, 0, 0]


def plain_passages(rows):
    """rows in the operator's order: (doc_id, text); runs of 51 words that came before go."""
    seen, out = set(), []
    for _, t in rows:
        spans = [m.span() for m in WORD.finditer(t)]
        words, gone = [t[a:b] for a, b in spans], set()
        for k in range(len(words) - 50):
            h = tuple(words[k : k + 51])
            if h in seen:
                gone.update(range(k, k + 51))
            seen.add(h)
        out.append([w for k, w in enumerate(words) if k not in gone])
    return out


def test_passages_of_short_documents(spark):
    rng = np.random.default_rng(4)
    new = lambda n: " ".join(f"v{x}" for x in rng.integers(0, 1 << 40, n))
    long, fifty, edge = new(432), new(50), new(51)
    rows = [(1, long), (2, long), (3, f"{new(5)}\n{long}\n{new(7)}"), (4, f"{fifty} {new(3)}"), (5, f"{new(3)} {fifty}"), (6, f"{edge} {new(2)}\n{new(60)}"), (7, f"{new(9)}\n{edge}\n{new(4)}")]
    rows += [(8, "same " * 200), (9, f"{new(20)} {long[1000:4000]} {new(20)}"), (10, " ".join(["loop", *new(60).split()] * 2)), (11, ""), (12, fifty), (13, fifty)]
    base = new(2000).split()
    rows += [(20 + k, " ".join(base[a : a + n])) for k, (a, n) in enumerate(zip(rng.integers(0, 1900, 60).tolist(), rng.integers(10, 200, 60).tolist(), strict=True))]
    found = {r.doc_id: r for r in passages.deduplicated(docs(spark, [(i, t, *corpus()[0][2:]) for i, t in [*rows, (2, long), (90, None)]])).collect()}
    for (i, t), left in zip(rows, plain_passages(rows), strict=True):
        assert WORD.findall(found[i].text) == left and found[i].n_words_removed == len(WORD.findall(t)) - len(left), i
        assert left != WORD.findall(t) or found[i].text == t
    assert found[2].text == "" and found[90].text is None and not WORD.findall(line_dedup.deduplicated(docs(spark, [(1, "", *corpus()[0][2:])])).first().text)
    kept = line_dedup.deduplicated(docs(spark, [(i, t, *corpus()[0][2:]) for i, t in [(1, long), (2, f"{new(1)} {long}")]])).collect()
    assert all(long in r.text for r in kept)  # what windows of whole lines leave
    assert passages.deduplicated(docs(spark, [])).count() == 0


def shingles(t):
    w = WORD.findall((t or "").translate({c: c + 32 for c in range(65, 91)}))
    return frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])


def plain_components(rows):
    sets = [(i, shingles(t)) for i, t in rows]
    parent = list(range(len(sets)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(sets)):
        for b in range(a):
            x, y = sets[a][1], sets[b][1]
            if x and y and 100 * len(x & y) >= 75 * len(x | y):
                parent[root(a)] = root(b)
    low = {}
    for k, (i, _) in enumerate(sets):
        if i is not None:
            low[root(k)] = min(low.get(root(k), i), i)
    return collections.Counter((i, len(s), low.get(root(k), i) if s else i) for k, (i, s) in enumerate(sets))


@pytest.mark.parametrize("heavy", [64, 2])
def test_ngram_join(spark, heavy, monkeypatch):
    monkeypatch.setattr(ngram_join, "HEAVY", heavy)
    rows = [(i, t) for i, t, *_ in corpus()]
    # a chain of near copies, whose ends are far apart, and a passage that many share
    words = corpus()[9][1].split()
    passage = " ".join(f"p{k}" for k in range(40))
    for k in range(24):
        rows.append((100 + k, " ".join([*(f"c{k}_{j}" if j < 3 * k else w for j, w in enumerate(words))])))
        rows.append((200 + k, passage + " " + " ".join(f"own{k}_{j}" for j in range(12 + k))))
        rows.append((300 + k, passage + f" e{k} f{k}"))
    found = ngram_join.grouped(docs(spark, [(i, t, *corpus()[0][2:]) for i, t in rows])).collect()
    assert collections.Counter((r.doc_id, r.n_shingles, r.component_id) for r in found) == plain_components(rows)


def test_ngram_join_empty_and_stage(spark):
    assert ngram_join.grouped(docs(spark, [])).count() == 0
    kept = ngram_join.stage(spark, docs(spark), "")
    assert kept.columns == docs(spark).columns
    ids = [r.doc_id for r in kept.collect()]
    assert 12 not in ids and 13 not in ids and 0 in ids and ids.count(None) == 2


def test_ngram_join_repeated_and_null_ids(spark):
    text = lambda name, skip=(), more=(): " ".join([*(f"{name}{k}" for k in range(100) if k not in skip), *more])
    rows = [(7, text(f"a{k}_")) for k in range(12)] + [(20 + k, text(f"a{k}_", more=["end"])) for k in range(12)]
    # a text without an id between two that only it joins
    for k in range(6):
        rows += [(40 + k, text(f"b{k}_", skip=range(15))), (None, text(f"b{k}_")), (50 + k, text(f"b{k}_", skip=range(85, 100)))]
    found = ngram_join.grouped(docs(spark, [(i, t, *corpus()[0][2:]) for i, t in rows])).collect()
    assert {r.component_id for r in found if r.doc_id is not None} == {7, *range(40, 46)}
    assert collections.Counter((r.doc_id, r.n_shingles, r.component_id) for r in found) == plain_components(rows)


def test_postings_find_every_close_pair():
    rng = np.random.default_rng(3)
    u = lambda n: rng.integers(0, 1 << 63, n, dtype=np.int64).astype(np.uint64)
    for n in [3, 4, 5, 7, 9, 12, 20, 33, 48, 60, 100, 240, 500]:
        for _ in range(30):
            x = np.unique(u(n))
            # as different as the threshold allows, by removal, addition or both
            drop = int(rng.integers(0, n // 4 + 1))
            kept = rng.permutation(x)[drop:]
            add = max(0, (4 * len(kept)) // 3 - n)
            y = np.unique(np.concatenate([kept, u(int(rng.integers(0, add + 1)))]))
            common = len(np.intersect1d(x, y))
            if 4 * common < 3 * (len(x) + len(y) - common) or np.array_equal(x, y):
                continue
            sigs = [set().union(*(ngram_join.postings(s, b)[0].tolist() for b in ngram_join.bands_of(len(s))), set()) for s in (x, y)]
            assert sigs[0] & sigs[1], (len(x), len(y), common)
            assert ngram_join.differ(ngram_join.sketch_of(x).tobytes(), ngram_join.sketch_of(y).tobytes()) <= len(x) + len(y) - 2 * common


def test_postings_travel_in_few_bytes():
    """Five bytes of each signature and the bucket's number give the pairs that whole signatures give."""
    texts = [prose(s, 80) for s in range(9)] + [prose(s, 80) + " tail" for s in range(9)]
    batch = pa.RecordBatch.from_pydict({"doc_id": list(range(len(texts))), "text": texts})
    out = [r for b in ngram_join.extract(7)(iter([batch])) for r in b.to_pylist() if r["kind"] == 1]
    assert {r["bucket"] for r in out} == set(range(7))
    assert sum(len(r["x"]) for r in out) == 5 * sum(len(r["y"]) // 8 for r in out)
    found = set()
    for bucket in range(7):
        mine = [pa.RecordBatch.from_pylist([r], pa.schema(list(zip(ngram_join.NAMES, ngram_join.KINDS, strict=True)))) for r in out if r["bucket"] == bucket]
        found |= {(r["a"], r["b"]) for b in ngram_join.meet(iter(mine)) for r in b.to_pylist() if r["kind"] == 2}
    holders = collections.defaultdict(set)
    for t in texts:
        tokens = next(ngram_join.shingle_sets(np.frombuffer(t.encode(), np.uint8), np.array([0, len(t)])))
        for band in ngram_join.bands_of(len(tokens)):
            for sig in ngram_join.postings(tokens, band)[0].tolist():
                holders[sig].add(ngram_join.node_of(tokens))
    assert found == {(x, min(group)) for group in holders.values() for x in group if x != min(group)} and len(found) >= 9


def test_buckets_with_few_pairs_are_asked_once(spark, monkeypatch):
    asked, across = [], ngram_join.across
    monkeypatch.setattr(ngram_join, "across", lambda *a, **k: asked.append(1) or across(*a, **k))
    passage = " ".join(f"p{k}" for k in range(60))
    rows = [(k, passage + " " + " ".join(f"own{k}_{j}" for j in range(30 + k))) for k in range(12)] + [(100, passage + " own3_0 own3_1 " + " ".join(f"own3_{j}" for j in range(33)))]
    found = ngram_join.grouped(docs(spark, [(i, t, *corpus()[0][2:]) for i, t in rows])).collect()
    assert collections.Counter((r.doc_id, r.n_shingles, r.component_id) for r in found) == plain_components(rows)
    assert len(asked) == 1


def test_shuffle_files_go_with_their_step(spark):
    manager = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()

    def files():
        return set(re.findall(r"shuffle_[0-9_]+\.data", manager.getAllFiles().mkString(" ")))

    before = files()
    kept = ngram_join.stored(spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count(), "test")
    for _ in range(50):
        if not files() - before:
            break
        time.sleep(0.1)
    assert not files() - before and kept.count() == 7


def plain_spans(t):
    def luhn(s):
        return sum(d if k % 2 == 0 else d * 2 - 9 * (d > 4) for k, d in enumerate(map(int, reversed(s)))) % 10 == 0

    digits = lambda v: re.sub("[^0-9]", "", v)
    kinds = {
        "email": (r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", lambda v: True),
        "ip": (r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", lambda v: all(int(x) <= 255 for x in v.split("."))),
        "card": (r"[0-9]([\x20-]?[0-9])+", lambda v: 16 <= len(digits(v)) <= 19 and luhn(digits(v))),
        "phone": (r"\+[0-9][\x20().0-9-]+[0-9]", lambda v: 8 <= len(digits(v)) <= 15),
    }
    return [f"{k}:{m.start()}:{m.end()}" for k, (p, ok) in kinds.items() for m in re.finditer(p, t) if ok(m.group())]


def test_pii_base(spark):
    awkward = ["a@b.com_x@y.z", "a@b.c@d.e.f", "1.2.3.4.5.6.7.8", "0001.0255.1.1", "+1+1 555 555 555", "4111-1111-1111-1111 4111 1111 1111 1111 1", "1" * 3000, "1 " * 3000, "a" * 20000 + "@x.y", "😀 +44 20 7946 0958 é 10.1.1.1", "a@b.cc " * 700]
    rows = [(i, t) for i, t, *_ in corpus()] + [(500 + i, t) for i, t in enumerate(awkward)]
    base, _ = pii.find(docs(spark, [(i, t, *corpus()[0][2:]) for i, t in rows]))
    got = collections.Counter((r.doc_id, r.s) for r in base.select("doc_id", pii.joined_spans(base["spans"]).alias("s")).collect())
    assert got == collections.Counter((i, ",".join(plain_spans(t or ""))) for i, t in rows)


def test_pii_disclosing_terms_and_redaction(spark):
    filler = ["common words stand here", "other text follows it", "nothing else to say", "plain talk goes on", "so it ends now"]
    rows = [(k, f"{filler[k % 5]} q{k} zorblax jim@host1.org r{k} {filler[(k + 1) % 5]}") for k in range(6)]
    rows += [(50 + k, f"{filler[k % 5]} number {k} of many") for k in range(60)]
    table = docs(spark, [(i, t, *corpus()[0][2:]) for i, t in rows])
    clean = {r.doc_id: r.text for r in pii.sanitised(table).collect()}
    assert len(clean) == len(rows)
    for k in range(6):
        assert "jim" not in clean[k] and "<EMAIL>" in clean[k] and "zorblax" not in clean[k] and f"q{k}" in clean[k]
    assert all(clean[i] == t for i, t in rows[6:])
    assert pii.sanitised(table).columns == table.columns
    assert pii.sanitised(docs(spark, [])).count() == 0


def test_pii_secrets_and_ladder(spark):
    hexed = "9233a8ecf7c5b09fe5949719b6b82bc439e9329b"
    rows = [(1, f'set token = "{hexed}" here'), (2, f"raw {hexed.upper()} end"), (3, "API_KEY: abcd1234efgh and password=hunter2hunter2"), (4, "token of thanks, keyhole, " + "w" * 60 + " " + "1" * 40), (5, None), (6, "")]
    table = docs(spark, [(i, t, *corpus()[0][2:]) for i, t in rows])
    clean = {r.doc_id: r.text for r in pii.sanitised(table).collect()}
    assert clean == {1: 'set token = "<SECRET>" here', 2: "raw <SECRET> end", 3: "API_KEY: <SECRET> and password=<SECRET>", 4: rows[3][1], 5: None, 6: ""}
    base, _ = pii.find(table)
    assert all(not r.spans for r in base.collect())
    forms = spark.createDataFrame([("1234",), ("a1b",), ("Zed",), ("zed",)], "t string")
    assert [r[0] for r in forms.select(pii.form(forms["t"])).collect()] == ["number", "code", "name", "word"]


def disclosed(spark, rows, **limits):
    table = docs(spark, [(i, t, *corpus()[0][2:]) for i, t in rows])
    return {r.doc_id: r.text for r in pii.sanitised(table, **limits).collect()}


def test_pii_repeated_signature(spark):
    # the same near words everywhere: one context, many texts; the second name stands far from the address
    gap = " ".join(f"common{j}" for j in range(40))
    rows = [(k, f"own{k} quuxley wrote {gap} regards zorblax jim@host1.org bye now") for k in range(20)]
    rows += [(100 + k, f"own{100 + k} wrote {gap} regards bye now") for k in range(400)]
    clean = disclosed(spark, rows)
    assert all("zorblax" not in clean[k] and "quuxley" not in clean[k] and f"own{k}" in clean[k] and "regards" in clean[k] for k in range(20))
    assert all(clean[i] == t for i, t in rows[20:])


def test_pii_copied_document(spark):
    one = " ".join(f"talk{k} zorblax jim@host1.org goes{k} on" for k in range(3))
    rows = [(k, one) for k in range(300)] + [(1000 + k, f"plain text number{k} on") for k in range(600)]
    clean = disclosed(spark, rows)
    assert all("zorblax" not in clean[k] and "talk1" in clean[k] for k in range(300))
    assert all(clean[i] == t for i, t in rows[300:])


def test_pii_counts_equal_plain_ones(spark):
    rng = np.random.default_rng(9)
    rows = [(k, " ".join([*(f"w{x}" for x in rng.zipf(1.4, 30) % 60), *(f"u{x}@host.org" for x in rng.integers(0, 12, rng.integers(0, 3)))])) for k in range(150)]
    rows += [(200 + k, rows[k][1]) for k in range(40)] + [(300, None)]
    texts = {t for _, t in rows if t is not None}
    words = {t: set(re.findall(r"\w{3,}", t)) for t in texts}
    held = {t: set(re.findall(r"u\d+@host.org", t)) for t in texts}
    expect = collections.defaultdict(set)
    for e in set().union(*held.values()):
        own = [t for t in texts if e in held[t]]
        for w in set().union(*(words[t] for t in own)):
            both, all_ = sum(w in words[t] for t in own), sum(w in words[t] for t in texts)
            contexts = {tuple(near) for t in own for near in near_words(t, e) if w in near}
            if (both >= 3 or len(contexts) >= 3) and len(own) < len(texts) and np.log2(both * len(texts) / (all_ * len(own))) >= 0.5 * np.log2(len(texts) / len(own)):
                for t in own:
                    expect[t].add(w)
    table = docs(spark, [(i, t, *corpus()[0][2:]) for i, t in rows])
    base, _ = pii.find(table)
    text_of = {r._key: r.text for r in pii.keyed(table).collect()}
    got = {text_of[r._key]: set(r.terms) for r in pii.disclosures(table, base, theta=0.5).collect()}
    assert got == dict(expect) and sum(map(len, got.values())) > 20


def near_words(t, e):
    for m in re.finditer(rf"(?<!\w){e}", t):
        left, right = t[max(0, m.start() - 80) : m.start()], t[m.end() : m.end() + 80]
        yield [*re.findall(r"\w{3,}", left)[::-1][:3], *re.findall(r"\w{3,}", right)[:3]]


def test_word_encoder_equals_library():
    from linestate import _tokenizer_assets
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(_tokenizer_assets.path(packing.VOCABULARY))
    encoder = packing.WordEncoder()
    for text in ["", "The THE the. The, the!? it's IT'S", "<|endoftext|> <|ENDOFTEXT|> a<|startoftext|>b", "x\x1cy z　w", "Σας ΣΑΣ İx J̌ é", "A. B: c; 3.5 2,5 x.y. ...", "日本 語。 ½² Ⅷ"]:
        assert encoder.encode(text).tolist() == tokenizer.encode(text, add_special_tokens=False).ids, text




def test_ngram_stage_tells_rows_by_text(spark):
    text = lambda name: " ".join(f"{name}{k}" for k in range(60))
    rows = [(1, text("a")), (2, text("a")), (2, text("b")), (2, text("b")), (3, text("b") + " more"), (None, text("a")), (4, text("c")), (4, text("c").upper()), (5, ""), (5, "")]
    table = docs(spark, [(i, t, *corpus()[0][2:]) for i, t in rows])
    kept = collections.Counter((r.doc_id, r.text) for r in ngram_join.stage(spark, table, "").collect())
    # the copy under 2 goes, the other text under 2 stays once; without an id nothing goes
    assert {k: n for k, n in kept.items() if k[0] != 4} == {(1, text("a")): 1, (2, text("b")): 1, (None, text("a")): 1, (5, ""): 2}
    assert sum(n for k, n in kept.items() if k[0] == 4) == 1


def test_digests_equal_library_hashes(spark):
    from linestate import _tokenizer_assets
    import tiktoken

    ranks = byte_bpe.load_ranks(_tokenizer_assets.path(byte_bpe.RANKS))
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    sha = lambda b: hashlib.sha256(b).hexdigest()
    long = prose(7, 3000) + "  \n\n" + "q" * 3000 + " \t x" * 500
    rows = [*corpus(), (600, long, *corpus()[0][2:])]
    expect = collections.Counter()
    for i, t, *_ in rows:
        ids = library.encode_ordinary(t or "")
        expect[i, len(ids), sha(",".join(map(str, ids)).encode()), sha((t or "").encode())] += 1
    assert collections.Counter(tuple(r) for r in byte_bpe.digests(docs(spark, rows)).collect()) == expect
    parts = byte_bpe.slabs(long, 100)
    assert "".join(parts) == long


def test_merges_side_by_side_and_alone_agree():
    bpe = byte_bpe.SegmentTreeBpe()
    rng = np.random.default_rng(11)
    pieces = [bytes(rng.choice(np.frombuffer(b"abcdeinthgros ", np.uint8), n)) for n in rng.integers(2, 64, 400)]
    for piece, ids in zip(pieces, bpe.merged(pieces), strict=True):
        found = np.frombuffer(ids, "<u4").tolist()
        assert b"".join(bpe.tokens[i] for i in found) == piece
        if piece not in bpe.ranks:
            assert bpe.merges.alone(bpe.single[np.frombuffer(piece, np.uint8)].tolist()) == found
