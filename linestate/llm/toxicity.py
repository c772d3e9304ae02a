"""Operator 5: toxicity from a learned lexicon, met by Levenshtein automata, with context windows.

Learning: of the labelled rows with crc32(doc_id) mod 5 <> 0, at most TRAIN_ROWS (those of smallest hash of doc_id; the documented bound of
this classifier) give the lexicon: words that toxic texts use far more often than others do, by a log-likelihood ratio. The rows fall in two
halves; features of either half come from the lexicon of the other, so the logistic regression on top is not fitted to words that only look
toxic by chance. Scoring uses the lexicon of both.

Scoring: a word is in the lexicon, or within one edit of a term of MIN_FUZZY letters and more. The second test walks the term trie in step
with the word's Levenshtein automaton (bit sets of reachable positions for 0 and 1 edits). A hit counts as quoted if quotation marks enclose it
or a reporting word stands in its window of WINDOW words, and as aimed if a second-person word or an exclamation mark stands there;
other hits in the window make it dense. Only the text is an input. Null and empty texts get a score from no features; a table
without labels of both kinds gives every document its share of toxic labels (0 if there are none). Rows are never dropped.
"""

from __future__ import annotations

import math
import re
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import extended, table

TRAIN_ROWS = 40_000
MAX_TERMS = 4_000
LEAST_LLR, LEAST_ODDS = 9.0, 1.5
MIN_FUZZY = 5
WINDOW = 6
REMEMBER = 300_000
WORD = re.compile(r"[^\W_]+")
#: Words that report speech and words that address somebody, in four languages.
REPORTS = frozenset("said says say wrote writes called calls quote quoted quotes word term sagte sagt schrieb nannte wort dit disait appelle mot dijo dice llama palabra".split())
ADDRESS = frozenset("you your yours youre du dich dir dein deine ihr euch tu toi ton ta vous votre te tú usted ustedes vosotros".split())
QUOTES = {'"': '"', "“": "”", "«": "»", "„": "“", "‘": "’"}
FEATURES = ("bias", "weight", "exact", "fuzzy", "distinct", "share", "dense", "aimed", "quoted")


class TermTrie:
    """Terms with weights; finds exact terms and terms within one edit."""

    def __init__(self, weights: dict[str, float], least: int = MIN_FUZZY):
        self.weights, self.root = weights, {}
        self.near: set[str] = set()
        for term in weights:
            if len(term) < least:
                continue
            node = self.root
            for c in term:
                node = node.setdefault(c, {})
            node[""] = term
            self.near.update([term, *(term[:i] + term[i + 1 :] for i in range(len(term)))])

    def fuzzy(self, word: str) -> str | None:
        """The heaviest term at one edit (insertion, deletion or substitution)."""
        # strings at one edit share the string itself or one with a letter less
        near = self.near
        if word not in near and not any(word[:i] + word[i + 1 :] in near for i in range(len(word))):
            return None
        bits: dict[str, int] = {}
        for i, c in enumerate(word):
            bits[c] = bits.get(c, 0) | 1 << i
        end, best = 1 << len(word), None
        stack = [(self.root, 1, 0b11)]
        while stack:
            node, zero, one = stack.pop()
            for c, below in node.items():
                if c == "":
                    if (zero | one) & end and (best is None or (self.weights[below], below) > (self.weights[best], best)):
                        best = below
                    continue
                match = bits.get(c, 0)
                # positions after c: by a match, or with the one edit as substitution, as letter missing in the word, as letter too many
                zero_next = (zero & match) << 1
                one_next = (one & match) << 1 | zero << 1 | zero | zero_next << 1
                if zero_next or one_next:
                    stack.append((below, zero_next, one_next))
        return best

    def find(self, word: str) -> tuple[str, float, bool] | None:
        """(term, weight, exact)."""
        if (w := self.weights.get(word)) is not None:
            return word, w, True
        if len(word) >= MIN_FUZZY - 1 and (term := self.fuzzy(word)) is not None:
            return term, self.weights[term], False
        return None


class Finder(dict):
    """Words looked up once; forgets all when full."""

    def __init__(self, trie: TermTrie):
        self.trie = trie

    def __missing__(self, word: str):
        if len(self) >= REMEMBER:
            self.clear()
        hit = self[word] = self.trie.find(word)
        return hit


def quoted_at(text: str, start: int, end: int, reach: int = 80) -> bool:
    before, after = text[max(0, start - reach) : start], text[end : end + reach]
    for opening, closing in QUOTES.items():
        if opening == closing:
            if before.count(opening) % 2 and closing in after:
                return True
        elif before.rfind(opening) > before.rfind(closing) and closing in after:
            return True
    return False


def features(text: str | None, finder: Finder) -> list[float]:
    """One number for each of FEATURES."""
    body = (text or "").lower()
    words = WORD.findall(body)
    found = [i for i, w in enumerate(words) if finder[w] is not None]
    if not found:
        return [1.0] + [0.0] * (len(FEATURES) - 1)
    wanted, spots = set(found), {}
    for i, m in enumerate(WORD.finditer(body)):
        if i in wanted:
            spots[i] = (m.start(), m.end())
    weight = exact = fuzzy = aimed = quoted = dense = 0.0
    terms = set()
    for k, i in enumerate(found):
        term, w, same = finder[words[i]]
        around = words[max(0, i - WINDOW) : i + WINDOW + 1]
        start, end = spots[i]
        if quoted_at(body, start, end) or not REPORTS.isdisjoint(around):
            quoted += 1
            continue
        others = sum(1 for j in found[max(0, k - WINDOW) : k + WINDOW + 1] if j != i and abs(j - i) <= WINDOW)
        dense = max(dense, others)
        aimed += not ADDRESS.isdisjoint(around) or "!" in body[end : end + 30]
        weight += w if same else w / 2
        exact, fuzzy = exact + same, fuzzy + (not same)
        terms.add(term)
    return [1.0, math.log1p(weight), math.log1p(exact), math.log1p(fuzzy), math.log1p(len(terms)), math.sqrt(100 * (exact + fuzzy) / len(words)), math.log1p(dense), math.log1p(aimed), math.log1p(quoted)]


def lexicon(counts: list[tuple[str, int, int]], n1: int, n0: int) -> dict[str, float]:
    """Terms with log-odds as weights, from (word, toxic documents, other documents)."""
    if not n1 or not n0:
        return {}
    share, found = n1 / (n1 + n0), []
    for word, a, b in counts:
        n = a + b
        llr = a * math.log(a / n / share) + (b * math.log(b / n / (1 - share)) if b else 0.0) if a else 0.0
        odds = math.log((a + 0.5) / (n1 + 1)) - math.log((b + 0.5) / (n0 + 1))
        if llr >= LEAST_LLR and odds >= LEAST_ODDS:
            found.append((llr, word, odds))
    return {word: odds for _, word, odds in sorted(found, reverse=True)[:MAX_TERMS]}


def fit(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, steps: int = 50) -> np.ndarray:
    """Logistic regression by Newton's method."""
    beta = np.zeros(x.shape[1])
    penalty = np.diag([1e-6] + [ridge] * (x.shape[1] - 1))
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + penalty, x.T @ (y - p) - penalty @ beta)
        beta += step
        if np.abs(step).max() < 1e-8:
            break
    return beta


def held_out() -> Column:
    return F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(5)) == 0, F.lit(False))


def learn(docs: DataFrame, labels: DataFrame, train_rows: int = TRAIN_ROWS) -> tuple[dict[str, float], np.ndarray]:
    """(lexicon, coefficients) from a bounded sample of labelled rows."""
    chosen = labels.where("doc_id is not null and toxic is not null").where(~held_out()).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("y"))
    chosen = chosen.orderBy(F.xxhash64("doc_id"), "doc_id").limit(train_rows)
    sample = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")

    def half(doc_id: int) -> int:
        return zlib.crc32(f"half {doc_id}".encode()) & 1

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: Counter = Counter()

        def out() -> pa.RecordBatch:
            w, h, y, n = zip(*((*k, v) for k, v in held.items()), strict=True)
            return pa.RecordBatch.from_arrays([pa.array(w, pa.string()), pa.array(h, pa.int32()), pa.array(y, pa.int32()), pa.array(n, pa.int64())], names=["word", "half", "y", "n"])

        for batch in batches:
            for doc_id, text, y in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "text", "y")), strict=True):
                h = half(doc_id)
                held.update((w, h, y) for w in {"", *WORD.findall((text or "").lower())})
            if len(held) > 500_000:
                yield out()
                held.clear()
        if held:
            yield out()

    is_toxic = lambda v, h: F.sum(F.when((F.col("y") == v) & (F.col("half") == h), F.col("n")).otherwise(0))
    words = sample.mapInArrow(count, "word string, half int, y int, n long").groupBy("word").agg(*(is_toxic(v, h).alias(f"n{v}{h}") for v in (0, 1) for h in (0, 1)))
    # a term needs LEAST_LLR, so at least as many toxic documents; the sample bounds how many words can have them
    rows = words.where("n10 + n11 >= 4 or word = ''").collect()
    total = next((r for r in rows if r["word"] == ""), None)
    if total is None:
        return {}, np.array([-30.0] + [0.0] * (len(FEATURES) - 1))
    rows = [r for r in rows if r["word"]]
    parts = [lexicon([(r["word"], r[f"n1{h}"], r[f"n0{h}"]) for r in rows], total[f"n1{h}"], total[f"n0{h}"]) for h in (0, 1)]
    both = lexicon([(r["word"], r["n10"] + r["n11"], r["n00"] + r["n01"]) for r in rows], total["n10"] + total["n11"], total["n00"] + total["n01"])
    if not both:
        share = (total["n10"] + total["n11"]) / sum(total[f"n{v}{h}"] for v in (0, 1) for h in (0, 1))
        return {}, np.array([math.log(max(share, 1e-13) / max(1 - share, 1e-13))] + [0.0] * (len(FEATURES) - 1))

    def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        finders = [Finder(TermTrie(x)) for x in parts]
        for batch in batches:
            rows = [[*features(text, finders[1 - half(doc_id)]), float(y)] for doc_id, text, y in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "text", "y")), strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(rows, pa.list_(pa.float64()))], names=["row"])

    measured = np.array([r[0] for r in sample.mapInArrow(measure, "row array<double>").collect()])  # at most train_rows rows of ten numbers
    return both, fit(measured[:, :-1], measured[:, -1])


def scored(docs: DataFrame, labels: DataFrame, train_rows: int = TRAIN_ROWS) -> DataFrame:
    """All rows and columns with score and predicted."""
    terms, beta = learn(docs, labels, train_rows)
    shared = docs.sparkSession.sparkContext.broadcast((terms, beta))  # at most MAX_TERMS terms
    schema = extended(docs.drop("score", "predicted").schema, "score double")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        terms, beta = shared.value
        finder = Finder(TermTrie(terms))
        for batch in batches:
            x = np.array([features(t.as_py(), finder) for t in batch.column("text")]).reshape(-1, len(FEATURES))
            score = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(score)], names=[*batch.schema.names, "score"])

    return docs.drop("score", "predicted").mapInArrow(run, schema).withColumn("predicted", (F.col("score") >= 0.5).cast("int"))


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scored(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "labels"))
    return found.select("doc_id", held_out().alias("held_out"), "score", "predicted")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: documents predicted toxic go."""
    return scored(docs, table(spark, sf_dir, "labels")).where("predicted = 0").select(*docs.columns)
