"""Language identification with bit-sliced Bloom filters.

Training counts character n-grams (letters in lower case, every run of other characters one
space) per language on a bounded sample.  An n-gram belongs to a language if enough of the
language's texts hold it and its share there is a fixed part of the largest share anywhere.
All languages share one Bloom filter sliced by bit: each position holds a mask of languages, in
words of 60, and the AND of the masks at an n-gram's positions gives all languages that contain
it at once.  Every label in the training part has a bit.

A text gets per-language counts of its n-grams; the share expected from false positives (the
filled part of a language's slice to the power of the number of hashes) is taken off, and the
language of the largest corrected share wins (ties: alphabetically first).  score is the
winner's part of all corrected shares; on request the winner's corrected share comes with it,
which does not depend on how many languages there are.

The sample: texts of the training part whose id digest lies below sample_texts / (texts of
the language), so about `sample_texts` a language.  The filter has `slots` positions whatever
the corpus, each of a word for every 60 languages; that is the bound of what is sent to the workers.

Null texts and texts without a letter get `und` with score 0, and so does every text if nothing
could be learned; a text that matches no language's n-grams gets the alphabetically first
language with score 0.  Null languages are not learned from.  Texts are read whole, however
long.  Repeated rows are scored alike.  Columns of the names that are added are replaced, others
stay.  An empty table gives an empty result.
"""

from __future__ import annotations

import sys
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecurve.llm.common import crc_mod, mix64, table, text_slices

SAMPLE_TEXTS = 4000
SLOTS = 1 << 17
HASHES = 3
WIDTHS = (2, 3, 4)
LEAST_SHARE = 0.02
LEAST_RATIO = 0.5
WORD_LANGUAGES = 60
UNKNOWN = "und"

_FOLD: np.ndarray | None = None


def _fold_table() -> np.ndarray:
    """For every code point its lower-case letter, or a space."""
    global _FOLD
    if _FOLD is None:
        t = np.full(sys.maxunicode + 1, 32, np.uint32)
        for c in range(0x30000):  # letters beyond these planes have no case and few texts
            ch = chr(c)
            if ch.isalpha():
                low = ch.lower()
                t[c] = ord(low) if len(low) == 1 else c
        for lo, hi in ((0x30000, 0x32400),):
            t[lo:hi] = np.arange(lo, hi, dtype=np.uint32)
        _FOLD = t
    return _FOLD


def grams(data: np.ndarray, offsets: np.ndarray, widths: tuple[int, ...] = WIDTHS) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each width: (hash of every n-gram, number of its text).  Then yields the letters of each text.

    Each text is read as if between two spaces; runs of characters that are no letters are one
    space.  N-grams lie inside one text and are no single space.
    """
    table_ = _fold_table()
    n = len(offsets) - 1
    whole = np.frombuffer(data.tobytes().decode("utf-8", "replace").encode("utf-32-le"), np.uint32)
    # characters begin at bytes that are no continuation
    heads = np.cumsum((data & 0xC0) != 0x80) if len(data) else np.zeros(0, np.int64)
    begins = np.where(offsets > 0, heads[np.maximum(offsets, 1) - 1], 0) if len(data) else np.zeros(n + 1, np.int64)
    owner = np.repeat(np.arange(n), np.diff(begins))
    # each text between two spaces of its own
    c = np.full(len(whole) + 2 * n, 32, np.uint32)
    owners = np.empty(len(c), np.int64)
    at = np.arange(len(whole)) + 2 * owner + 1
    c[at], owners[at] = table_[whole], owner
    texts = np.arange(n)
    owners[begins[:-1] + 2 * texts] = texts
    owners[begins[1:] + 2 * texts + 1] = texts
    space = c == 32
    letters = np.bincount(owners[~space], minlength=n)
    keep = np.ones(len(c), bool)
    keep[1:] = ~space[1:] | ~space[:-1] | (owners[1:] != owners[:-1])
    c, owners = c[keep].astype(np.uint64), owners[keep]
    for w in widths:
        m = len(c) - w + 1
        if m <= 0:
            yield np.empty(0, np.uint64), np.empty(0, np.int64)
            continue
        h = c[:m] + np.uint64((w * 0x9E3779B97F4A7C15) & 0xFFFFFFFFFFFFFFFF)
        for k in range(1, w):
            h = h * np.uint64(0x100000001B3) + c[k : k + m]
        same = owners[:m] == owners[w - 1 :]
        yield mix64(h[same]), owners[:m][same]
    yield letters, np.empty(0, np.int64)


@dataclass(frozen=True)
class Filter:
    """masks: by position, a row for every WORD_LANGUAGES languages; rates: false-positive rate of each language."""

    languages: tuple[str, ...]
    masks: np.ndarray
    rates: np.ndarray
    widths: tuple[int, ...] = WIDTHS

    def languages_of(self, hashes: np.ndarray, word: int = 0) -> np.ndarray:
        masks = self.masks[word]
        size = np.uint64(len(masks))
        step = (hashes >> np.uint64(32)) | np.uint64(1)
        out = masks[(hashes % size).astype(np.int64)]
        for k in range(1, HASHES):
            out = out & masks[((hashes + np.uint64(k) * step) % size).astype(np.int64)]
        return out

    def scores(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(corrected share per text and language, letters per text)."""
        n, m = len(texts), len(self.languages)
        shares, letters = np.zeros((n, m)), np.zeros(n, np.int64)
        for i, j, data, offsets in text_slices(texts):
            hits, total = np.zeros((j - i, m)), np.zeros(j - i)
            *found, (per_text, _) = grams(data, offsets, self.widths)
            for hashes, owner in found:
                total += np.bincount(owner, minlength=j - i)
                for k in range(m):
                    if k % WORD_LANGUAGES == 0:
                        mask = self.languages_of(hashes, k // WORD_LANGUAGES)
                    bit = (mask >> np.uint64(k % WORD_LANGUAGES)) & np.uint64(1)
                    hits[:, k] += np.bincount(owner, bit.astype(np.float64), minlength=j - i)
            rate = hits / np.maximum(total, 1)[:, None]
            shares[i:j] = np.maximum(0, (rate - self.rates) / np.maximum(1e-9, 1 - self.rates))
            letters[i:j] = per_text
        return shares, letters


def _count(widths: tuple[int, ...]):
    """(lang, gram, texts): in how many texts of this task each n-gram occurs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            langs = batch["lang"].dictionary_encode()
            names, codes = langs.dictionary.to_pylist(), langs.indices.to_numpy()
            for i, j, data, offsets in text_slices(batch["text"]):
                *found, _ = grams(data, offsets, widths)
                h = np.concatenate([x for x, _ in found])
                owner = np.concatenate([o for _, o in found])
                order = np.lexsort((h, owner))
                h, owner = h[order], owner[order]
                first = np.ones(len(h), bool)
                first[1:] = (h[1:] != h[:-1]) | (owner[1:] != owner[:-1])
                h, lang = h[first], codes[i:j][owner[first]]
                for code in np.unique(lang):
                    g, c = np.unique(h[lang == code], return_counts=True)
                    yield pa.RecordBatch.from_pydict({"lang": pa.array([names[code]] * len(g)), "gram": g.view(np.int64), "texts": c.astype(np.int64)})

    return run


def learn(docs: DataFrame, sample_texts: int = SAMPLE_TEXTS, slots: int = SLOTS, widths: tuple[int, ...] = WIDTHS) -> Filter:
    """docs: doc_id, text, lang: the rows to learn from."""
    usable = docs.where("lang IS NOT NULL AND text IS NOT NULL").select("doc_id", "text", "lang")
    totals = usable.groupBy("lang").agg(F.count("*").alias("n")).collect()
    sizes = {r["lang"]: r["n"] for r in totals}
    languages = tuple(sorted(sizes))
    if not languages:
        return Filter((), np.zeros((1, 1), np.uint64), np.zeros(0), widths)
    part = F.create_map(*[x for k, v in sizes.items() for x in (F.lit(k), F.lit(min(1.0, sample_texts / v)))])
    draw = F.pmod(F.xxhash64(F.lit("sample"), "doc_id"), F.lit(1 << 30)) / float(1 << 30)
    sample = usable.where(F.col("lang").isin(*languages)).where(draw < F.element_at(part, F.col("lang"))).select("text", "lang")
    counts = sample.mapInArrow(_count(widths), "lang string, gram long, texts long").groupBy("lang", "gram").agg(F.sum("texts").alias("texts"))
    sampled = {r["lang"]: r["n"] for r in sample.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    per = F.create_map(*[x for k in languages for x in (F.lit(k), F.lit(float(max(1, sampled.get(k, 0)))))])
    bit = F.create_map(*[x for k, name in enumerate(languages) for x in (F.lit(name), F.lit(1 << k % WORD_LANGUAGES).cast("long"))])
    word = F.create_map(*[x for k, name in enumerate(languages) for x in (F.lit(name), F.lit(k // WORD_LANGUAGES))])
    shares = counts.select("gram", "lang", (F.col("texts") / F.element_at(per, F.col("lang"))).alias("share"))
    masks = (
        shares.groupBy("gram")
        .agg(F.max("share").alias("most"), F.collect_list(F.struct("lang", "share")).alias("by"))  # one entry a language
        .select("gram", F.explode(F.filter("by", lambda x: (x["share"] >= LEAST_SHARE) & (x["share"] >= LEAST_RATIO * F.col("most")))).alias("x"))
        .groupBy("gram", F.element_at(word, F.col("x.lang")).alias("word"))
        .agg(F.bit_or(F.element_at(bit, F.col("x.lang"))).alias("mask"))
    )

    def positions(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            h = b["gram"].to_numpy().view(np.uint64)
            step = (h >> np.uint64(32)) | np.uint64(1)
            for k in range(HASHES):
                at = (h + np.uint64(k) * step) % np.uint64(slots)
                yield pa.RecordBatch.from_pydict({"at": at.astype(np.int64), "word": b["word"], "mask": b["mask"]})

    sliced = masks.mapInArrow(positions, "at long, word int, mask long").groupBy("at", "word").agg(F.bit_or("mask").alias("mask"))
    rows = sliced.toArrow()  # at most `slots` rows a word
    table_ = np.zeros((-(-len(languages) // WORD_LANGUAGES), slots), np.uint64)
    table_[rows["word"].to_numpy(), rows["at"].to_numpy()] = rows["mask"].to_numpy().view(np.uint64)
    filled = np.array([((table_[k // WORD_LANGUAGES] >> np.uint64(k % WORD_LANGUAGES)) & np.uint64(1)).mean() for k in range(len(languages))])
    return Filter(languages, table_, filled**HASHES, widths)


def identify(docs: DataFrame, model: Filter, names: tuple[str, ...] = ("lang_pred", "score")) -> DataFrame:
    """Adds the language, its score and, with a third name, its corrected share to docs (column text); columns of these names are replaced."""
    spark = docs.sparkSession
    docs = docs.drop(*names)
    held = spark.sparkContext.broadcast(model)
    schema = docs.schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = held.value
        labels = np.array([*m.languages, UNKNOWN], object)
        for batch in batches:
            shares, letters = m.scores(batch["text"])
            if len(m.languages):
                best = shares.argmax(1)
                share = shares.max(1)
                score = share / np.maximum(1e-12, shares.sum(1))
            else:
                best, share, score = np.zeros(len(letters), int), np.zeros(len(letters)), np.zeros(len(letters))
            best[letters == 0] = len(m.languages)
            score[letters == 0] = share[letters == 0] = 0
            made = [pa.array(labels[best], pa.string()), pa.array(score), pa.array(share)][: len(names)]
            yield pa.RecordBatch.from_arrays([*batch.columns, *made], [*batch.schema.names, *names])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in schema)
    return docs.mapInArrow(run, f"{fields}, `{names[0]}` string" + "".join(f", `{n}` double" for n in names[1:]))


def op10_bitmask_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = learn(docs.where(crc_mod("doc_id", 5) != 0).select("doc_id", "text", "lang"))
    marked = docs.select("doc_id", (crc_mod("doc_id", 5) == 0).alias("held_out"), "text")
    return identify(marked, model).drop("text")


QUERIES = {"op10_bitmask_filters": op10_bitmask_filters}
SQL: dict[str, str] = {}
