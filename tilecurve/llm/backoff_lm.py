"""A word n-gram model as a weighted automaton with failure arcs.

States are the contexts seen in training.  A state has an arc for every word that followed it
and a failure arc to the next shorter context; reading a text from left to right carries the
state along and adds up the log10 weights of the arcs taken.  With c(h) the occurrences of a
context h, c(hw) those of h followed by w, and p' the next lower order,

    arc of a seen word   (c(hw) + strength * p'(w)) / (c(h) + strength)
    failure arc          strength / (c(h) + strength)

which is a proper distribution at every state; the lowest order is add-one-half over the
training words and one unknown word.  A context never seen is no state: its text is at the state
of the longest suffix that was seen.  The part of the automaton that a pack's texts can reach is
compiled from the corpus counts of its n-grams, and all texts of the pack walk it side by side.

Counting and looking up share one exchange.  Texts are cut into packs of a few MB; a pack sends
its distinct n-grams, with how often its training texts hold them, to buckets by hash, and the
buckets send the corpus counts back.  Words go first, as the weights need their two totals;
longer n-grams follow and their counts travel on to the walk without being written in between.
The number of buckets follows the size of the texts, so that a task's part stays the same; what
travels grows with the input, and nothing is broadcast or collected but the two totals.

Words are `[^\\x20\\x09-\\x0D]+` with A-Z folded; each text ends with one end token.  Words are
known by 64-bit hashes, longer n-grams by hashes SPARE_BITS wider than the number of training tokens.  Null text is empty: one end token.  A text longer than a pack is a pack
of its own, walked whole.  Repeated rows train and score each, with equal results; nothing depends on ties.
Columns of other names are ignored.  Without training texts every token has the weight of the one unknown word.  An empty
table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecurve.llm.common import crc_mod, hash_words, materialise, mix64, parts_for, table

ORDER = 2
QUERY_ORDER = 3
STRENGTH = 100.0
PACK_BYTES = 4 << 20
TASK_BYTES = 4 << 20
#: n-grams beyond words travel by the upper bits of their hashes: this many more than count the training tokens,
#: so that one in 2**SPARE_BITS meets another's count, at every size of the corpus
SPARE_BITS = 24
END = np.uint64(0xE0D0E0D0E0D0E0D1)
BEGIN = np.uint64(0xB0E0B0E0B0E0B0E1)


def token_stream(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hashes of all tokens, each text followed by END; bounds of the texts)."""
    found = hash_words(data, offsets)
    n = len(offsets) - 1
    bounds = found.bounds + np.arange(n + 1)
    out = np.empty(len(found.hashes) + n, np.uint64)
    ends = np.zeros(len(out), bool)
    ends[bounds[1:] - 1] = True
    out[ends] = END
    out[~ends] = found.hashes
    return out, bounds


def ngram_hashes(tokens: np.ndarray, bounds: np.ndarray, order: int) -> list[np.ndarray]:
    """For k = 1..order the hash of the k-gram that ends at each token; BEGIN stands before a text."""
    starts = bounds[:-1]
    grams = [tokens]
    previous = np.empty_like(tokens)
    previous[1:] = tokens[:-1]
    previous[starts] = BEGIN
    context = previous
    for k in range(2, order + 1):
        grams.append(mix64(mix64(context + np.uint64(k)) ^ tokens))
        if k < order:
            # the context of length k ends one token earlier
            longer = np.empty_like(context)
            longer[1:] = grams[-1][:-1]
            longer[starts] = mix64(np.full(len(starts), BEGIN) + np.uint64(k))
            context = longer
    return grams


class Pack:
    """Distinct n-grams of a pack's texts, by order, with their counts in its training texts."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, train: np.ndarray, order: int, first: int = 1):
        """first: the shortest n-grams wanted."""
        self.tokens, self.bounds = token_stream(data, offsets)
        sizes = np.diff(self.bounds)
        weight = np.repeat(train.astype(np.int64), sizes)
        starts = self.bounds[:-1]
        self.keys, self.places, self.counts = [], [], []
        for k, grams in enumerate(ngram_hashes(self.tokens, self.bounds, order), 1):
            if k < first:
                continue
            w = weight
            if k == 1 and order > 1:  # the empty context's own successor count: how many texts begin
                grams, w = np.append(grams, BEGIN), np.append(weight, int(train.sum()))
            keys, place = np.unique(grams, return_inverse=True)
            self.keys.append(keys)
            self.places.append(place[: len(self.tokens)])
            self.counts.append(np.bincount(place, w, minlength=len(keys)).astype(np.int64))
        self.starts = starts


class Run:
    """Consecutive whole texts of about a pack: what a pack is made of."""

    def __init__(self) -> None:
        self.ids: list = []
        self.train = bytearray()
        self.texts: list[bytes] = []
        self.size = 0

    def add(self, doc_id: object, train: bool, text: bytes) -> None:
        self.ids.append(doc_id)
        self.train.append(1 if train else 0)
        self.texts.append(text)
        self.size += len(text)

    def mark(self) -> int:
        """The pack's id: equal runs have equal ones."""
        whole = xxhash.xxh64_intdigest(repr(self.ids).encode(), seed=xxhash.xxh32_intdigest(b"".join(self.texts)))
        return int(np.uint64(whole).view(np.int64))

    def sizes(self) -> np.ndarray:
        return np.array([len(t) for t in self.texts], np.int64)

    def pack(self, order: int, first: int) -> Pack:
        offsets = np.concatenate([[0], np.cumsum(self.sizes())])
        return Pack(np.frombuffer(b"".join(self.texts), np.uint8), offsets, np.frombuffer(bytes(self.train), np.uint8).astype(bool), order, first)


def _runs(batches: Iterator[pa.RecordBatch], pack_bytes: int) -> Iterator[Run]:
    run = Run()
    for batch in batches:
        for doc_id, text, train in zip(batch["doc_id"].to_pylist(), batch["text"], batch["train"].to_pylist(), strict=True):
            t = text.as_buffer().to_pybytes() if text.is_valid else b""
            if run.texts and run.size + len(t) > pack_bytes:
                yield run
                run = Run()
            run.add(doc_id, bool(train), t)
    if run.texts:
        yield run


def pack_texts(docs: DataFrame, pack_bytes: int = PACK_BYTES) -> DataFrame:
    """docs: doc_id, text, train.  Rows of (pack, ids, train, sizes, data): compressed runs of whole texts."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    id_type = _arrow_kind(kind)

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        squeeze = zstandard.ZstdCompressor(level=3)
        for run in _runs(batches, pack_bytes):
            columns = [pa.array([run.mark()]), pa.array([run.ids], pa.list_(id_type)), pa.array([bytes(run.train)]), pa.array([run.sizes().tobytes()]), pa.array([squeeze.compress(b"".join(run.texts))])]
            yield pa.RecordBatch.from_arrays(columns, ["pack", "ids", "train", "sizes", "data"])

    return docs.mapInArrow(pack, f"pack long, ids array<{kind}>, train binary, sizes binary, data binary")


def _arrow_kind(kind: str) -> pa.DataType:
    return {"bigint": pa.int64(), "int": pa.int32()}.get(kind, pa.string())


def _open(row: dict, order: int) -> tuple[Pack, np.ndarray]:
    data = np.frombuffer(zstandard.decompress(row["data"]) if row["data"] else b"", np.uint8)
    offsets = np.concatenate([[0], np.cumsum(np.frombuffer(row["sizes"], np.int64))])
    train = np.frombuffer(row["train"], np.uint8).astype(bool)
    return Pack(data, offsets, train, order), train


def _narrow(counts: np.ndarray) -> bytes:
    """Counts with a leading byte for their width, compressed."""
    top = int(counts.max(initial=0))
    kind = next(d for d in (np.uint8, np.uint16, np.uint32, np.int64) if top <= np.iinfo(d).max)
    return zstandard.compress(bytes([np.dtype(kind).itemsize]) + counts.astype(kind).tobytes(), 1)


def _wide(data: bytes) -> np.ndarray:
    data = zstandard.decompress(data)
    kind = {1: np.uint8, 2: np.uint16, 4: np.uint32, 8: np.int64}[data[0]]
    return np.frombuffer(data, kind, offset=1).astype(np.int64)


def _shut(keys: np.ndarray) -> bytes:
    """Sorted keys as differences, byte by byte: the high bytes are nearly all zero."""
    steps = np.diff(keys, prepend=np.uint64(0))
    return zstandard.compress(np.ascontiguousarray(steps.view(np.uint8).reshape(-1, 8).T).tobytes(), 1)


def _opened(data: bytes) -> np.ndarray:
    planes = np.frombuffer(zstandard.decompress(data), np.uint8).reshape(8, -1)
    return np.cumsum(np.ascontiguousarray(planes.T).view(np.uint64).ravel(), dtype=np.uint64)


def _edges(keys: np.ndarray, buckets: int) -> np.ndarray:
    """Where each bucket's run of the sorted keys begins; buckets are equal ranges of the hash."""
    step = (1 << 64) // buckets
    return np.append(np.searchsorted(keys, np.arange(buckets, dtype=np.uint64) * np.uint64(step)), len(keys))


ASKED = "bucket long, gram long, pack long, keys binary, counts binary"


def _requests(first: int, order: int, buckets: int, begins: bool, bits: int, pack_bytes: int):
    """What each pack asks about its n-grams of first..order words, by the upper `bits` of their hashes; begins: the marks of beginnings with them."""
    schema = pa.schema([("bucket", pa.int64()), ("gram", pa.int64()), ("pack", pa.int64()), ("keys", pa.binary()), ("counts", pa.binary())])
    shift = np.uint64(64 - bits)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for texts in _runs(batches, pack_bytes):
            p, mark = texts.pack(max(order, 2 if begins else 1), first), texts.mark()
            out: dict[str, list] = {c: [] for c in schema.names}
            for k in range(order - first + 1):
                edges = _edges(p.keys[k], buckets)
                for b in range(buckets):
                    lo, hi = edges[b], edges[b + 1]
                    if lo < hi:
                        for c, v in zip(out, (b, first + k, mark, _shut(p.keys[k][lo:hi] >> shift), _narrow(p.counts[k][lo:hi])), strict=True):
                            out[c].append(v)
            yield pa.RecordBatch.from_pydict(out, schema)

    return run


def _answers(key: tuple, group: pa.Table) -> pa.Table:
    """Corpus counts for every pack's keys of one bucket and order, and what the bucket adds to the totals."""
    gram = key[1].as_py()
    parts = [_opened(x.as_py()) for x in group["keys"]]
    counts = np.concatenate([_wide(x.as_py()) for x in group["counts"]])
    joined = np.concatenate(parts)
    order = np.argsort(joined, kind="stable")
    ordered = joined[order]
    first = np.ones(len(ordered), bool)
    first[1:] = ordered[1:] != ordered[:-1]
    total = np.add.reduceat(counts[order], np.flatnonzero(first))
    back = np.empty(len(joined), np.int64)
    back[order] = total[np.cumsum(first) - 1]
    ends = np.cumsum([len(x) for x in parts])
    real = ordered[first] != BEGIN
    n = len(parts)
    tokens = [int(total[real].sum()) if gram == 1 else 0] + [0] * (n - 1)
    types = [int((total[real] > 0).sum()) if gram == 1 else 0] + [0] * (n - 1)
    blobs = [_narrow(x) for x in np.split(back, ends[:-1])]
    return pa.table({"pack": group["pack"], "gram": group["gram"], "bucket": group["bucket"], "counts": pa.array(blobs, pa.binary()), "tokens": tokens, "types": types})


ANSWER = "pack long, gram long, bucket long, counts binary, tokens long, types long"


class Automaton:
    """What a pack's texts reach of the automaton.

    The state after the last k words is the k-gram they form, so states and arcs have the n-gram's
    place in the pack: arcs[k] holds the log10 weight of the (k+1)-grams, seen[k] whether they were
    learned, fails[k] and links[k] the weight and target of the failure arc of a k-word state.
    The last entry of fails and links is the state in which every text begins.
    """

    def __init__(self, p: Pack, corpus: list[np.ndarray], strength: float, z: float):
        begun = int(corpus[0][np.searchsorted(p.keys[0], BEGIN)]) if len(corpus) > 1 else 0
        weight = (corpus[0] + 0.5) / z
        self.order, self.begun = len(corpus), begun
        self.arcs, self.seen = [np.log10(weight)], [corpus[0] > 0]
        self.fails, self.links = [np.zeros(1)], [np.zeros(1, np.int64)]
        last = None
        for k in range(1, self.order):
            some = np.empty(len(p.keys[k]), np.int64)  # a token at which the n-gram ends
            some[p.places[k]] = np.arange(len(p.tokens))
            context = corpus[k - 1][p.places[k - 1][some - 1]]
            context[np.isin(some, p.starts)] = begun
            weight = (corpus[k] + strength * weight[p.places[k - 1][some]]) / (context + strength)
            self.arcs.append(np.log10(weight))
            self.seen.append(corpus[k] > 0)
            self.fails.append(np.log10(strength / (np.append(corpus[k - 1], begun) + strength)))
            self.links.append(np.append(np.zeros(len(corpus[0]), np.int64) if last is None else p.places[k - 2][last], -1))
            last = some

    def walk(self, p: Pack) -> np.ndarray:
        """log10 weight of each text, read from left to right; longer texts come first, so that those at an end drop off."""
        sizes = np.diff(p.bounds)
        by = np.argsort(-sizes, kind="stable")
        total = np.zeros(len(sizes))
        running = len(sizes) - np.searchsorted(np.sort(sizes), np.arange(sizes.max(initial=0)), side="right")
        depth = np.full(len(sizes), self.order - 1 if self.begun else 0)
        state = np.full(len(sizes), -1)
        starts = p.bounds[:-1][by]
        for j, n in enumerate(running.tolist()):
            at = starts[:n] + j
            d, s, t = depth[:n], state[:n], total[:n]
            for k in range(self.order - 1, 0, -1):
                stuck = np.flatnonzero(d == k)
                stuck = stuck[~self.seen[k][p.places[k][at[stuck]]]]
                if len(stuck):
                    t[stuck] += self.fails[k][s[stuck]]
                    s[stuck] = self.links[k][s[stuck]]
                    d[stuck] -= 1
            known = self.seen[0][p.places[0][at]]
            for k in range(self.order):
                there = np.flatnonzero(d == k)
                if len(there):
                    grams = p.places[k][at[there]]
                    t[there] += self.arcs[k][grams]
                    if k < self.order - 1:
                        s[there] = grams
                    else:  # the arc of a full state leads to the state without its first word
                        s[there] = p.places[max(k - 1, 0)][at[there]]
            d += known
            np.minimum(d, self.order - 1, out=d)
        out = np.empty(len(sizes))
        out[by] = total
        return out


def _scored(order: int, strength: float, tokens: int, types: int, id_kind: pa.DataType):
    z = tokens + 0.5 * (types + 1)

    def run(key: tuple, packs: pa.Table, answers: pa.Table) -> pa.Table:
        found: dict[int, list] = {}
        for gram, bucket, counts in zip(answers["gram"].to_pylist(), answers["bucket"].to_pylist(), answers["counts"], strict=True):
            found.setdefault(gram, []).append((bucket, counts))
        out: list[pa.Table] = []
        corpus: list[np.ndarray] = []
        if packs.num_rows:
            for k in range(1, order + 1):
                # a pack that came twice has its answers twice, equal ones
                each = dict(found.get(k, []))
                corpus.append(np.concatenate([_wide(each[b].as_py()) for b in sorted(each)]))
        for row in packs.to_pylist():
            p, train = _open(row, order)
            known = corpus[0][p.places[0]]
            base = np.log10((known + 0.5) / z)
            cut = p.bounds[:-1]
            out.append(
                pa.table(
                    {
                        "doc_id": pa.array(row["ids"], id_kind),
                        "held_out": pa.array(~train),
                        "n_tokens": np.diff(p.bounds).astype(np.int64),
                        "n_known": np.add.reduceat((known > 0).astype(np.int64), cut),
                        "train_tokens": np.full(len(cut), tokens, np.int64),
                        "base_score": np.add.reduceat(base, cut),
                        "score": Automaton(p, corpus, strength, z).walk(p),
                    }
                )
            )
        empty = pa.schema([("doc_id", id_kind), ("held_out", pa.bool_()), ("n_tokens", pa.int64()), ("n_known", pa.int64()), ("train_tokens", pa.int64()), ("base_score", pa.float64()), ("score", pa.float64())])
        return pa.concat_tables(out) if out else empty.empty_table()

    return run


def scans_only(df: DataFrame) -> bool:
    """Whether df is read from files row by row, and so gives the same rows in the same order whenever it is evaluated."""
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    return {line.lstrip(" +-:").split(" ")[0] for line in plan.splitlines() if line.strip()} <= {"Project", "Filter", "Relation", "RelationV2"}


def score(docs: DataFrame, order: int = ORDER, strength: float = STRENGTH, pack_bytes: int = PACK_BYTES) -> DataFrame:
    """docs: doc_id, text, train.  Learns from rows with train, scores all rows.

    Texts are read, and cut into the same packs, once for the words, once for longer n-grams and
    once for the walk; docs that are not simply read from files are written first.
    """
    spark = docs.sparkSession
    docs = docs.select("doc_id", "text", "train")
    docs = docs if scans_only(docs) else materialise(docs, "texts")
    parts = parts_for(docs, TASK_BYTES)

    def answered(first: int, last: int, bits: int) -> DataFrame:
        asked = docs.mapInArrow(_requests(first, last, parts, order > 1, bits, pack_bytes), ASKED)
        return asked.repartition(parts, "bucket").groupBy("bucket", "gram").applyInArrow(_answers, ANSWER)

    answers = materialise(answered(1, 1, 64), "answers")
    total = answers.agg(F.sum("tokens").alias("tokens"), F.sum("types").alias("types")).first()
    tokens, types = total["tokens"] or 0, total["types"] or 0
    if order > 1:
        answers = answers.unionByName(answered(2, order, min(64, tokens.bit_length() + SPARE_BITS)))
    kind = docs.schema["doc_id"].dataType.simpleString()
    run = _scored(order, strength, tokens, types, _arrow_kind(kind))
    fields = f"doc_id {kind}, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
    back = answers.drop("tokens", "types").repartition(parts, "pack")
    packs = pack_texts(docs, pack_bytes).repartition(parts, "pack")
    return packs.groupBy("pack").cogroup(back.groupBy("pack")).applyInArrow(run, fields)


def op7_backoff_automaton(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return score(docs.select("doc_id", "text", (crc_mod("doc_id", 5) != 1).alias("train")), QUERY_ORDER)


QUERIES = {"op7_backoff_automaton": op7_backoff_automaton}
SQL: dict[str, str] = {}
