"""Quality rules over lines that many documents of a host share.

Base rules look at one text.  The corpus rule hashes every normalised line (A-Z and other
letters in lower case, white space collapsed), counts per host the distinct documents that
hold it, removes lines above the limit, and rejects documents that lose more than half of
their words.  Documents are told apart by their whole text: rows of equal text count once, so
that exact copies of a text do not make its own lines look like boilerplate; every other
document that holds a line counts.  The limit is `max(floor_docs, share * rows of the host)`,
the same share at every size of a host.

Null text has no words and fails the base rules; a null source is the host ''.  Texts are
worked on whole, whatever their length; an empty text has no lines.  Repeated rows are
judged each, with equal results.  Lines are known by 64-bit hashes; a line at the limit stays.
Columns of other names are ignored by `judged` and kept as they are by `cleaned`.  An empty
table gives an empty result.  Only DataFrame functions run here.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecurve.llm.common import WS_CLASS, materialise, table, words

FLOOR_DOCS = 10
SHARE = 0.01
MIN_WORDS = 50
LOST_PERCENT = 50


def normalised_lines(text: Column) -> Column:
    """All \\n-split lines, trimmed, lower case, white space collapsed; lines without a word are ''."""
    flat = F.lower(F.regexp_replace(F.coalesce(text, F.lit("")), r"[\x20\x09\x0B-\x0D]+", " "))
    return F.transform(F.split(flat, "\n"), lambda line: F.trim(line))


def digest(line: Column) -> Column:
    return F.xxhash64(line)


def once(value: Column) -> Column:
    """value behind a generator: filters above it don't make the optimizer copy it into lambdas."""
    return F.explode(F.array(value))


def base_measures(docs: DataFrame) -> DataFrame:
    """Adds n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words and base_failed."""
    text = F.coalesce(F.col("text"), F.lit(""))
    split = docs.select("*", once(words(F.col("text"))).alias("_w"))
    split = split.withColumn("_lines", F.filter(F.split(text, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")))
    n = F.size("_w")
    windows = F.when(
        n >= 3,
        F.transform(F.slice("_w", 1, n - 2), lambda x, i: F.xxhash64(x, F.get("_w", i + 1), F.get("_w", i + 2))),
    ).otherwise(F.array().cast("array<bigint>"))
    counted = split.select(
        *[c for c in docs.columns],
        n.cast("long").alias("n_words"),
        F.char_length(F.array_join("_w", "")).cast("long").alias("word_chars"),
        (F.char_length(text) - F.char_length(F.regexp_replace(text, r"[#*$%&|<>]", ""))).cast("long").alias("n_symbols"),
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"),
        windows.alias("_h"),
    )
    # most texts repeat no window: only the others sort theirs
    ranked = F.when(
        F.size(F.array_distinct("_h")) < F.size("_h"),
        F.sort_array(F.transform("_h", lambda h, i: F.struct(h.alias("h"), i.alias("i")))),
    )
    sorted_ = counted.select("*", once(ranked).alias("_s"))

    def twice(x: Column, k: Column) -> Column:
        before = (k > 0) & F.coalesce(F.get("_s", k - 1)["h"] == x["h"], F.lit(False))
        return before | F.coalesce(F.get("_s", k + 1)["h"] == x["h"], F.lit(False))

    starts = F.sort_array(F.transform(F.filter("_s", twice), lambda x: x["i"]))
    zero = F.struct(F.lit(-3).alias("last"), F.lit(0).cast("long").alias("covered"))
    covered = F.aggregate(
        starts,
        zero,
        lambda acc, i: F.struct(i.alias("last"), (acc["covered"] + F.least(F.lit(3), i - acc["last"])).cast("long").alias("covered")),
        lambda acc: acc["covered"],
    )
    repeated = F.coalesce(covered, F.lit(0).cast("long"))
    out = sorted_.withColumn("n_repeat_words", repeated).drop("_s", "_h")
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    return out.withColumn("base_failed", failed)


def frequent_lines(docs: DataFrame, floor_docs: int = FLOOR_DOCS, share: float = SHARE) -> DataFrame:
    """(host, line, docs): lines that more distinct documents of their host hold than its limit.  docs: text, source.

    Each text brings a line once; (host, line, text) is reduced map-side before it is shuffled,
    then (host, line), so a hot line or host arrives as one partial count a task.
    """
    host = F.coalesce(F.col("source"), F.lit("")).alias("host")
    held = docs.select(host, text_key(F.col("text")).alias("document"), F.explode(F.array_distinct(F.transform(F.filter(normalised_lines(F.col("text")), lambda x: x != ""), digest))).alias("line"))
    counts = held.groupBy("host", "line").agg(F.count_distinct("document").alias("docs")).where(F.col("docs") > floor_docs)
    sizes = docs.groupBy(host).agg(F.count("*").alias("host_docs"))
    return counts.join(sizes, "host").where(F.col("docs") > F.greatest(F.lit(float(floor_docs)), F.lit(share) * F.col("host_docs"))).select("host", "line", "docs")


def removed_lines(docs: DataFrame, frequent: DataFrame) -> DataFrame:
    """Per document with such lines: doc_id, text_key, host, lines (digests removed), words_removed.

    Line occurrences meet the few frequent lines in a plain equi-join, which Spark splits where
    one line is hot; only the hits move on.
    """
    host = F.coalesce(F.col("source"), F.lit("")).alias("host")
    lines = docs.select("doc_id", host, text_key(F.col("text")).alias("text_key"), F.filter(normalised_lines(F.col("text")), lambda x: x != "").alias("ls"))
    n = F.size(F.split(F.col("l"), " "))
    each = lines.select("doc_id", "host", "text_key", F.explode("ls").alias("l")).select("doc_id", "host", "text_key", digest(F.col("l")).alias("line"), n.alias("n"))
    hits = each.join(frequent.select("host", "line"), ["host", "line"])
    # repeated rows of one document hold each line once more: copies of the row divide out
    rows = docs.groupBy("doc_id", host, text_key(F.col("text")).alias("text_key")).agg(F.count("*").alias("copies"))
    per_doc = hits.groupBy("doc_id", "host", "text_key").agg(F.sum("n").alias("n"), F.collect_set("line").alias("lines"))
    doubled = rows.where("copies > 1").select(F.col("doc_id").alias("d"), F.col("host").alias("h"), F.col("text_key").alias("t"), "copies")
    on = F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("host") == F.col("h")) & (F.col("text_key") == F.col("t"))
    fixed = per_doc.join(doubled, on, "left")
    words_removed = (F.col("n") / F.coalesce(F.col("copies"), F.lit(1))).cast("long")
    return fixed.select("doc_id", "host", "text_key", "lines", words_removed.alias("words_removed"))


def text_key(text: Column) -> Column:
    return F.xxhash64(F.coalesce(text, F.lit("")))


def _verdicts(docs: DataFrame, limits: dict) -> DataFrame:
    """Measures, removed lines and verdict by (doc_id, host, text_key); written, as texts move only later."""
    frequent = materialise(frequent_lines(docs, **limits), "frequent-lines")
    hits = removed_lines(docs, frequent)
    rows = docs.select("doc_id", F.coalesce("source", F.lit("")).alias("host"), text_key(F.col("text")).alias("text_key"), "text")
    base = base_measures(rows).drop("text").alias("b")
    full = base.join(hits.alias("r"), _same("b", "r"), "left").select("b.*", "lines", F.coalesce("words_removed", F.lit(0)).cast("long").alias("words_removed"))
    depleted = 100 * F.col("words_removed") > LOST_PERCENT * F.col("n_words")
    return full.withColumn("kept", ~F.col("base_failed") & ~depleted)


def _same(left: str, right: str) -> Column:
    keys = F.col(f"{left}.host") == F.col(f"{right}.host"), F.col(f"{left}.text_key") == F.col(f"{right}.text_key")
    return F.col(f"{left}.doc_id").eqNullSafe(F.col(f"{right}.doc_id")) & keys[0] & keys[1]


def judged(docs: DataFrame, **limits) -> DataFrame:
    """docs: doc_id, text, source.  All measures, words_removed and kept; text is not returned."""
    return _verdicts(docs, limits).drop("host", "text_key", "lines")


def cleaned(docs: DataFrame, **limits) -> DataFrame:
    """Documents that are kept, without their frequent lines; the columns of docs, n_chars renewed."""
    verdicts = materialise(_verdicts(docs, limits).select("doc_id", "host", "text_key", "lines", "kept"), "verdicts")
    passed = verdicts.where("kept").dropDuplicates(["doc_id", "host", "text_key"]).alias("r")
    keyed = docs.select(F.struct("*").alias("row"), "doc_id", F.coalesce("source", F.lit("")).alias("host"), text_key(F.col("text")).alias("text_key"))
    full = keyed.alias("b").join(passed, _same("b", "r")).select("row", "lines")
    whole = F.col("row.text")
    zipped = F.arrays_zip(F.split(whole, "\n").alias("raw"), normalised_lines(whole).alias("flat"))
    opened = full.select("row", "lines", once(F.when(F.col("lines").isNotNull(), zipped)).alias("flat"))
    rest = F.filter("flat", lambda x: ~F.array_contains("lines", digest(x["flat"])))
    joined = F.array_join(F.transform(rest, lambda x: x["raw"]), "\n")
    done = opened.select("row", F.when(F.col("lines").isNull(), whole).otherwise(joined).alias("cleaned"))
    now = {"text": F.col("cleaned"), "n_chars": F.char_length("cleaned").cast("long")}
    return done.select(*[now.get(c, F.col("row")[c]).alias(c) for c in docs.columns])


def op3_line_frequency(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judged(table(spark, sf_dir, "documents").select("doc_id", "text", "source"))


_WS = r"[\x20\x09-\x0D]"
_SQL = rf"""
WITH d AS (SELECT doc_id, coalesce(source, '') AS host, coalesce(text, '') AS text FROM documents),
w AS (SELECT doc_id, text, list_filter(regexp_split_to_array(text, '{_WS}+'), lambda x: x <> '') AS w,
  list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS l FROM d),
win AS (SELECT doc_id, i, w[i] || ' ' || w[i+1] || ' ' || w[i+2] AS t FROM (SELECT doc_id, w, unnest(range(1, len(w) - 1)) AS i FROM w)),
rep AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, t) AS c FROM win) WHERE c > 1),
cov AS (SELECT doc_id, count(DISTINCT i + k) AS n_repeat_words FROM rep, range(0, 3) r(k) GROUP BY doc_id),
base AS (SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(length(array_to_string(w, '')) AS BIGINT) AS word_chars,
  CAST(length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
  CAST(len(l) - len(list_distinct(l)) AS BIGINT) AS n_dup_lines, CAST(coalesce(n_repeat_words, 0) AS BIGINT) AS n_repeat_words FROM w LEFT JOIN cov USING (doc_id)),
h AS (SELECT doc_id, host, text, trim(l, ' ') AS line, len(string_split(trim(l, ' '), ' ')) AS n
  FROM (SELECT doc_id, host, text, unnest(string_split(lower(regexp_replace(text, '[\x20\x09\x0B-\x0D]+', ' ', 'g')), chr(10))) AS l FROM d) WHERE trim(l, ' ') <> ''),
f AS (SELECT host, line, count(DISTINCT text) AS docs FROM h GROUP BY 1, 2),
s AS (SELECT host, count(*) AS host_docs FROM d GROUP BY 1),
bad AS (SELECT f.host, line FROM f JOIN s USING (host) WHERE docs > {FLOOR_DOCS} AND docs > {SHARE}::DOUBLE * host_docs),
r AS (SELECT doc_id, CAST(sum(n) AS BIGINT) AS words_removed FROM h JOIN bad USING (host, line) GROUP BY 1),
j AS (SELECT base.*, (n_words < {MIN_WORDS} OR 100 * n_repeat_words > 50 * n_words) AS base_failed, coalesce(words_removed, 0) AS words_removed FROM base LEFT JOIN r USING (doc_id))
SELECT *, NOT base_failed AND NOT (100 * words_removed > {LOST_PERCENT} * n_words) AS kept FROM j"""

QUERIES = {"op3_line_frequency": op3_line_frequency}
SQL = {"op3_line_frequency": _SQL}
