"""Operator 10: personal data. Patterns find protected entities; corpus statistics then find terms that give them away.

A base span is an email, ip, card or phone; a secret is a value after a word like token, or a long run of letters and digits. The
normalised value of either is a protected entity. A term is a word of three letters or
digits and more. All counts are of distinct texts, so copies count once and equal signatures under different texts count each:
n(e) texts hold the entity, n(t, e) both, n(t) the term, N is the number of distinct texts. From these
    PMI(t, e) = log2(n(t, e) N / (n(t) n(e))),   IC(e) = log2(N / n(e)):
a term discloses e if it has support and PMI >= theta IC (theta = 1 means that the term alone identifies e). It has support if
`support` texts hold both, or if it is among the three words nearest to e on either side in `support` different contexts (which
one text can have, however often it is copied). In documents that hold e, such terms outside other spans climb a ladder by
PMI / IC: from theta on they give way to the class of their form (number, code, name, word), from theta_wide on to that of all
terms, and from theta_remove on they go.

Candidates are all words of the texts that hold e. Entities with the same set of texts have the same counts for every term, so
that they are counted as one class: a list of many entities costs what one entity costs.

Everything is built-in functions. Positions are code points, from the lengths of what lies between matches; possessive patterns keep
the matcher linear. Null texts are empty; rows with the same doc_id and text get the same result; an empty table gives none.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import let, stored, table

#: The patterns of the contract, made possessive and anchored at the start of a run (or the end of the match before).
PATTERNS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}",
    "card": r"(?<![0-9])[0-9]++(?:[\x20-][0-9]++)*+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: Secrets: what follows a word for them and an equals sign or colon, and long runs of letters and digits together.
SECRET = (
    r"(?<=(?i:token|secret|passwd|password|api[_-]?key|access[_-]?key|private[_-]?key)[\"']?[\x20\x09]{0,3}[:=][\x20\x09]{0,3}[\"']?)[A-Za-z0-9+/_.-]{8,}+"
    r"|(?<![A-Za-z0-9+/_-])(?=[A-Za-z+/_-]{0,64}[0-9])(?=[0-9+/_-]{0,64}[A-Za-z])[A-Za-z0-9+/_-]{32,}+"
)
TERM = r"[\p{L}\p{N}_]{3,}+"
NEAR_CHARS, NEAR = 80, 3
#: The ladder: from THETA on a term gives way to the class of its form, from THETA_WIDE on to that of all terms, from THETA_REMOVE on it goes.
SUPPORT, THETA, THETA_WIDE, THETA_REMOVE = 3, 0.9, 0.95, 0.99
#: Rows up to which a small side is sent to every task; beyond it the join shuffles.
SMALL = 100_000
SPANS = "array<struct<kind:string,start:int,end:int,value:string,left:string,right:string>>"


def valid(kind: str, value: Column) -> Column:
    digits = F.regexp_replace(value, "[^0-9]", "")
    if kind == "ip":
        part = r"0*(?:25[0-5]|2[0-4][0-9]|1[0-9]{2}|[0-9]{1,2})"
        return value.rlike(rf"\A{part}(?:\.{part}){{3}}\z")
    if kind == "card":
        return F.when(F.length(digits).between(16, 19), F.call_function("luhn_check", digits)).otherwise(False)
    return F.length(digits).between(8, 15) if kind == "phone" else F.lit(True)


def prefix_sums(values: Column, block: int = 512) -> Column:
    """Running sums of an int array, block by block, so that long arrays cost little more than linear work."""

    def small(x: Column, base: Column) -> Column:
        return F.slice(F.aggregate(x, F.array(base), lambda a, v: F.concat(a, F.array(F.element_at(a, -1) + v))), 2, F.size(x))

    def big(v: Column) -> Column:
        blocks = F.transform(F.sequence(F.lit(0), F.floor((F.size(v) - 1) / block).cast("int")), lambda b: F.slice(v, b * block + 1, block))
        sums = let(blocks, lambda bs: F.concat(F.array(F.lit(0)), small(F.transform(bs, lambda x: F.aggregate(x, F.lit(0), lambda a, y: a + y)), F.lit(0))))
        return let(blocks, lambda bs: let(sums, lambda s: F.flatten(F.transform(bs, lambda x, i: small(x, F.get(s, i))))))

    return F.when(F.size(values) <= block, small(values, F.lit(0))).otherwise(big(values))


def spans_of(text: Column, kind: str, pattern: str, keep) -> Column:
    """All matches that `keep` accepts, in order, with what stands next to them."""

    def placed(m: Column) -> Column:
        def with_gaps(p: Column) -> Column:
            gaps = F.transform(m, lambda x, k: F.length(F.get(p, k)) + F.coalesce(F.length(F.get(m, k - 1)), F.lit(0)))
            return let(let(gaps, lambda g: prefix_sums(g)), lambda s: F.filter(F.transform(m, lambda x, k: F.struct(F.lit(kind).alias("kind"), F.get(s, k).alias("start"), (F.get(s, k) + F.length(x)).alias("end"), x.alias("value"), F.substring(F.get(p, k), -NEAR_CHARS, NEAR_CHARS).alias("left"), F.substring(F.get(p, k + 1), 1, NEAR_CHARS).alias("right"))), lambda x: keep(x["value"])))

        return F.when(F.exists(m, keep), let(F.split(text, pattern, -1), with_gaps)).otherwise(F.array().cast(SPANS))

    return let(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), placed)


def base_spans(text: Column) -> Column:
    """Spans of the four base kinds, kind by kind."""
    body = F.coalesce(text, F.lit(""))
    none = F.array().cast(SPANS)
    test = lambda k: lambda v: valid(k, v)
    there = {"email": F.contains(body, F.lit("@")), "phone": F.contains(body, F.lit("+")), "ip": F.lit(True), "card": F.lit(True)}
    return F.concat(*(F.when(there[k], spans_of(body, k, p, test(k))).otherwise(none) for k, p in PATTERNS.items()))


def secret_spans(text: Column) -> Column:
    """Secrets outside the four base kinds, as spans of kind `secret`."""
    body = F.coalesce(text, F.lit(""))
    there = body.rlike(r"[0-9][A-Za-z]|[A-Za-z][0-9]|(?i:token|secret|passw|key)[\"']?[\x20\x09]{0,3}[:=]")
    return F.when(there, spans_of(body, "secret", SECRET, lambda v: v.isNotNull())).otherwise(F.array().cast(SPANS))


def form(term: Column) -> Column:
    """The class of a term by its form, the first step of the ladder."""
    return F.when(term.rlike(r"\A[0-9]+\z"), "number").when(term.rlike("[0-9]"), "code").when(term.rlike(r"\A\p{Lu}"), "name").otherwise("word")


def keyed(docs: DataFrame) -> DataFrame:
    return docs.withColumn("_key", F.xxhash64("text"))


def entity(span: Column) -> Column:
    value = span["value"]
    return F.concat(span["kind"], F.lit(":"), F.when(span["kind"].isin("card", "phone"), F.regexp_replace(value, "[^0-9]", "")).when(span["kind"] == "secret", value).otherwise(F.lower(value)))


def terms(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(TERM), F.lit(0))


def small(df: DataFrame, limit: int = SMALL) -> DataFrame:
    """The table with a broadcast hint if it has at most `limit` rows."""
    return F.broadcast(df) if df.limit(limit + 1).count() <= limit else df


def blanked(text: Column, spans: Column) -> Column:
    """Text of the same length with spaces in place of the spans."""
    inner = F.sort_array(F.transform(spans, lambda x: F.struct(x["start"].alias("start"), x["end"].alias("end"))))
    start = F.struct(F.lit(0).alias("end"), F.array().cast("array<string>").alias("parts"))

    def step(a: Column, s: Column) -> Column:
        end, gap = F.greatest(a["end"], s["end"]), F.greatest(s["start"] - a["end"], F.lit(0))
        return F.struct(end.alias("end"), F.concat(a["parts"], F.array(F.substring(text, a["end"] + 1, gap), F.repeat(F.lit(" "), end - a["end"] - gap))).alias("parts"))

    return F.aggregate(inner, start, step, lambda a: F.concat(F.array_join(a["parts"], ""), F.substring(text, a["end"] + 1, F.length(text))))


def term_counts(docs: DataFrame) -> DataFrame:
    """(term, n_t): the number of distinct texts with the term."""
    texts = keyed(docs.where("text is not null")).groupBy("_key").agg(F.first("text").alias("text"))
    return texts.select(F.explode(F.array_distinct(terms(F.col("text")))).alias("term")).groupBy("term").agg(F.count("*").alias("n_t"))


def disclosures(docs: DataFrame, base: DataFrame, support: int = SUPPORT, theta: float = THETA, theta_remove: float = THETA_REMOVE, theta_wide: float = THETA_WIDE) -> DataFrame:
    """(_key, terms, wide, gone) for texts that hold entities and terms that reveal them; counts cover the whole corpus."""
    near = F.concat(F.slice(F.reverse(terms(F.col("s.left"))), 1, NEAR), F.slice(terms(F.col("s.right")), 1, NEAR))
    held = base.where(F.size("spans") + F.size("secrets") > 0).dropDuplicates(["_key"]).select("_key", F.explode(F.concat("spans", "secrets")).alias("s")).select("_key", entity(F.col("s")).alias("entity"), near.alias("near"))
    held = stored(held, "pii-mentions")
    places = held.select("entity", "_key").distinct()
    same = F.xxhash64(F.count("*"), F.sum(F.col("_key").cast("decimal(38,0)")), F.bit_xor(F.xxhash64("_key")))
    of_entity = places.groupBy("entity").agg(F.count("*").alias("n_e"), same.alias("class"))
    contexts = held.groupBy("entity", F.xxhash64("near").alias("context")).agg(F.first("near").alias("near"))
    beside = contexts.select("entity", F.explode(F.array_distinct("near")).alias("term")).groupBy("entity", "term").agg(F.count("*").alias("contexts")).where(F.col("contexts") >= support)
    beside = stored(beside.select("entity", "term"), "pii-beside")
    wanted = of_entity.join(beside.select("entity", F.lit(True).alias("beside")).distinct(), "entity", "left").where((F.col("n_e") >= support) | F.col("beside"))
    wanted = stored(wanted, "pii-entities")
    of_text = stored(places.join(small(wanted), "entity").groupBy("_key").agg(F.collect_set(F.struct("class", "n_e")).alias("classes")), "pii-classes")
    beside = beside.join(wanted, "entity").select("class", "term", F.lit(True).alias("near")).distinct()
    # counted by class and term before the terms' own counts join: words by themselves would be a row for each text
    words = keyed(docs.where("text is not null")).join(small(of_text), "_key").dropDuplicates(["_key"]).select("classes", F.explode(F.array_distinct(terms(F.col("text")))).alias("term"))
    pairs = words.select("term", F.explode("classes").alias("c")).groupBy("c.class", "c.n_e", "term").agg(F.count("*").alias("n_te"))
    pairs = stored(pairs.join(beside, ["class", "term"], "left").where((F.col("n_te") >= support) | F.col("near")).drop("near"), "pii-pairs")
    n = float(max(docs.where("text is not null").select(F.xxhash64("text")).distinct().count(), 1))
    pmi = F.log2(F.col("n_te") * n / (F.col("n_t") * F.col("n_e")))
    ic = F.log2(n / F.col("n_e"))
    revealing = pairs.join(term_counts(docs), "term").where((ic > 0) & (pmi >= theta * ic)).select("class", "term", (pmi >= theta_wide * ic).alias("wide"), (pmi >= theta_remove * ic).alias("gone"))
    revealing = stored(revealing, "pii-disclosures")
    found = of_text.select("_key", F.explode("classes.class").alias("class")).join(small(revealing), "class")
    return found.groupBy("_key").agg(F.collect_set("term").alias("terms"), F.collect_set(F.when(F.col("wide"), F.col("term"))).alias("wide"), F.collect_set(F.when(F.col("gone"), F.col("term"))).alias("gone"))


def added_spans(docs: DataFrame, base: DataFrame, **limits) -> DataFrame:
    """(_key, added): spans of disclosing terms outside base spans, one row for each distinct text that has some."""
    of_text = stored(disclosures(docs, base, **limits), "pii-documents")
    affected = keyed(docs).join(small(of_text), "_key").dropDuplicates(["_key"])
    rest = let(F.concat(base_spans(F.col("text")), secret_spans(F.col("text"))), lambda s: blanked(F.col("text"), s))
    affected = affected.select("_key", "terms", "wide", "gone", rest.alias("rest"))
    words = spans_of(F.col("rest"), "term", TERM, lambda v: F.array_contains("terms", F.lower(v)))
    return affected.select("_key", F.transform(words, lambda x: F.struct(F.when(F.array_contains("gone", F.lower(x["value"])), "removed").when(F.array_contains("wide", F.lower(x["value"])), "term").otherwise(form(x["value"])).alias("kind"), x["start"].alias("start"), x["end"].alias("end"), x["value"].alias("value"), x["left"].alias("left"), x["right"].alias("right"))).alias("added"))


def find(docs: DataFrame, **limits) -> tuple[DataFrame, DataFrame]:
    """Rows (doc_id, _key, spans, secrets) of base spans and secrets, and (_key, added) of terms; _key stands for the text."""
    base = stored(keyed(docs.select("doc_id", "text")).select("doc_id", "_key", base_spans(F.col("text")).alias("spans"), secret_spans(F.col("text")).alias("secrets")), "pii-base")
    return base, added_spans(docs.select("doc_id", "text"), base, **limits)


def joined_spans(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))), ",")


def op10_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    base, added = find(table(spark, sf_dir, "documents"))
    rows = base.join(small(stored(added, "pii-added")), "_key", "left")
    count = lambda kind: F.size(F.filter("spans", lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return rows.select("doc_id", *map(count, PATTERNS), F.sha2(joined_spans(F.col("spans")), 256).alias("base_sha256"), joined_spans(F.concat("spans", "secrets", F.coalesce("added", F.array().cast(SPANS)))).alias("spans"), F.size("secrets").cast("long").alias("n_secret"), F.coalesce(F.size("added"), F.lit(0)).cast("long").alias("n_term"))


def redacted(text: Column, spans: Column) -> Column:
    """Text with every span replaced by its class, or dropped; overlapping spans are one, named after the first."""
    inner = F.sort_array(F.transform(spans, lambda x: F.struct(x["start"].alias("start"), (-x["end"]).alias("end"), x["kind"].alias("kind"))))
    start = F.struct(F.lit(0).alias("end"), F.array().cast("array<string>").alias("parts"))

    def step(a: Column, s: Column) -> Column:
        mark = F.when(s["kind"] == "removed", "").otherwise(F.concat(F.lit("<"), F.upper(s["kind"]), F.lit(">")))
        fresh = F.struct((-s["end"]).alias("end"), F.concat(a["parts"], F.array(F.substring(text, a["end"] + 1, s["start"] - a["end"]), mark)).alias("parts"))
        return F.when(s["start"] >= a["end"], fresh).otherwise(F.struct(F.greatest(a["end"], -s["end"]).alias("end"), a["parts"].alias("parts")))

    return F.aggregate(inner, start, step, lambda a: F.concat(F.array_join(a["parts"], ""), F.substring(text, a["end"] + 1, F.length(text))))


def sanitised(docs: DataFrame, **limits) -> DataFrame:
    """All rows and columns with text redacted; texts without a span are untouched."""
    _, added = find(docs, **limits)
    whole = docs.select(F.struct("*").alias("row"))  # one name, so that no column of docs can clash
    text = F.col("row.text")
    rows = whole.join(small(stored(added, "pii-added")), F.xxhash64("row.text") == F.col("_key"), "left")
    spans = F.concat(base_spans(text), secret_spans(text), F.coalesce("added", F.array().cast(SPANS)))
    clean = let(spans, lambda s: F.when(F.size(s) > 0, redacted(text, s)).otherwise(text))
    return rows.select(*(clean.alias(c) if c == "text" else F.col("row").getField(c).alias(c) for c in docs.columns))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: every document stays, its text sanitised."""
    return sanitised(docs)
