"""Exact Jaccard join of word-shingle sets with prefix trees.

0. Membership in large sets of keys is tested first with Bloom filters of a fixed size (BITS):
   what passes wrongly is dropped by an exact join later, so the filters only spare traffic.
1. Every set's shingles are counted over the whole corpus (compressed sorted runs to hash
   buckets).  The most frequent ones, at most `CAPACITY`, get tiers by the logarithm of their
   count; the global order is rare before frequent, then by hash.  Any such order is right; the
   counts only make it a good one.
2. Equal sets become one class.  A class is known by the shingles of its prefix: two sets that
   reach the threshold share a prefix shingle at places that leave enough behind it.
3. Classes that meet at a prefix shingle are first compared with the most typical class there,
   one pair a class and shingle; the links give components.  Then every pair of different
   components that still meets under the length and place bounds is compared.  Pairs inside a
   component need no comparison, so a large group of copies costs its size, not its square.
4. Comparison: the partners of a class are cut into chunks of bounded bytes, and the sets of a chunk are stored
   in a prefix tree (sequences in the reverse global order, frequent shingles first, sorted, with
   the depth each shares with the one before).  One traversal keeps the overlap along the path,
   so shared parts are matched once, and a branch is left as soon as the shingles that remain
   below cannot make up the overlap that is needed.

Classes that meet at a shingle are joined by bands of set size: sets of one band or of
neighbouring ones can be near enough, others never meet.  Exchanges get as many partitions as
the size of the texts asks for.

Texts without words have the empty set and link with nothing; texts of fewer words than a
shingle have their word sequence as their one shingle.  Null text is empty; a long text is one
set, and one chunk if it fills it.  Repeated rows are
documents of their own with equal sets; null ids are never the smallest of a component that
holds another; of classes of equal weight at a shingle the one of the larger hash leads.
Columns of other names are ignored by the join and kept by one_of_each.  An empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecurve.llm.common import discard, materialise, mix64, parts_for, shingle_sets, table

WIDTH, PERCENT = 3, 90
CAPACITY = 1 << 20
LEAST_COUNT = 8
RUN = 1 << 21
CHUNK = 256
CHUNK_BYTES = 4 << 20
TASK_BYTES = 8 << 20
BITS = 26


# ---------------------------------------------------------------- frequencies


def _encode_run(keys: np.ndarray) -> bytes:
    """Sorted keys as differences of 4 or 8 bytes."""
    gaps = np.diff(keys, prepend=np.uint64(0))
    small = len(gaps) < 2 or int(gaps[1:].max()) < 1 << 32
    return bytes([small]) + gaps[:1].tobytes() + (gaps[1:].astype(np.uint32) if small else gaps[1:]).tobytes()


def _decode_run(data: bytes) -> np.ndarray:
    rest = np.frombuffer(data, np.uint32 if data[0] else np.uint64, offset=9).astype(np.uint64)
    return np.cumsum(np.concatenate([np.frombuffer(data[1:9], np.uint64), rest]), dtype=np.uint64)


def _all_shingles(width: int):
    def sets(batch: pa.RecordBatch, seen: set) -> Iterator[np.ndarray]:
        for _, s in shingle_sets(batch["text"], width):
            yield s

    return sets


def _prefixes(batch: pa.RecordBatch, seen: set) -> Iterator[np.ndarray]:
    """The prefix of each class, once a task."""
    flat, ends = _flat(batch["prefix"])
    for k, c in enumerate(batch["class"].to_pylist()):
        if c not in seen:
            seen.add(c)
            yield np.sort(flat[ends[k] : ends[k + 1]])


def _flat(lists: pa.ListArray) -> tuple[np.ndarray, np.ndarray]:
    ends = lists.offsets.to_numpy()
    return lists.values.to_numpy()[ends[0] : ends[-1]].view(np.uint64), ends - ends[0]


def _runs(sets, buckets: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("bucket", pa.int64()), ("keys", pa.binary()), ("counts", pa.binary())])
        step = (1 << 48) // buckets + 1

        def flush(sets: list[np.ndarray]) -> pa.RecordBatch:
            keys, counts = np.unique(np.concatenate(sets) >> np.uint64(16), return_counts=True)
            edges = np.append(np.searchsorted(keys, np.arange(buckets, dtype=np.uint64) * np.uint64(step)), len(keys))
            full = [b for b in range(buckets) if edges[b] < edges[b + 1]]
            cut = [slice(edges[b], edges[b + 1]) for b in full]
            return pa.RecordBatch.from_pydict({"bucket": full, "keys": [_encode_run(keys[c]) for c in cut], "counts": [counts[c].astype(np.uint32).tobytes() for c in cut]}, schema)

        held, size = [], 0
        seen: set = set()
        for batch in batches:
            for s in sets(batch, seen):
                if len(s):
                    held.append(s)
                    size += len(s)
                if size >= RUN:
                    yield flush(held)
                    held, size = [], 0
        if held:
            yield flush(held)

    return run


def _summed(least: int):
    def run(group: pa.Table) -> pa.Table:
        return _sum_runs(group, least)

    return run


def _sum_runs(group: pa.Table, least: int) -> pa.Table:
    keys = np.concatenate([_decode_run(x.as_py()) for x in group["keys"]])
    counts = np.concatenate([np.frombuffer(x.as_py(), np.uint32) for x in group["counts"]]).astype(np.int64)
    order = np.argsort(keys, kind="stable")
    keys = keys[order]
    first = np.flatnonzero(np.append(True, keys[1:] != keys[:-1]))
    total = np.add.reduceat(counts[order], first)
    often = total >= least
    return pa.table({"key": keys[first][often].view(np.int64), "docs": total[often]})


class Tiers:
    """Tier of each of the most frequent shingles (by the upper 48 bits of its hash); others have 0."""

    def __init__(self, keys: np.ndarray, tiers: np.ndarray, bits: int = 23):
        order = np.argsort(keys)
        self.keys, self.tiers, self.mask = keys[order], tiers[order], np.uint64((1 << bits) - 1)
        self.maybe = np.zeros(1 << bits, bool)
        self.maybe[(self.keys & self.mask).astype(np.int64)] = True

    def of(self, hashes: np.ndarray) -> np.ndarray:
        out = np.zeros(len(hashes), np.uint8)
        if len(self.keys):
            key = hashes >> np.uint64(16)
            at = np.flatnonzero(self.maybe[(key & self.mask).astype(np.int64)])
            place = np.minimum(np.searchsorted(self.keys, key[at]), len(self.keys) - 1)
            hit = self.keys[place] == key[at]
            out[at[hit]] = self.tiers[place[hit]]
        return out


def counted(rows: DataFrame, sets, least: int) -> DataFrame:
    """(key, docs): upper 48 bits of the shingles that at least `least` of the sets hold."""
    buckets = 2 * parts_for(rows, TASK_BYTES)
    runs = rows.mapInArrow(_runs(sets, buckets), "bucket long, keys binary, counts binary").repartition(buckets, "bucket")
    return materialise(runs.groupBy("bucket").applyInArrow(_summed(least), "key long, docs long"), "counted")


def frequent_shingles(docs: DataFrame, width: int) -> Tiers:
    spark = docs.sparkSession
    often = counted(docs.select("text"), _all_shingles(width), LEAST_COUNT)
    level = F.floor(F.log2("docs")).cast("int")
    sizes = {r["level"]: r["n"] for r in often.groupBy(level.alias("level")).agg(F.count("*").alias("n")).collect()}  # one row a power of two
    lowest, total = 64, 0
    for k in sorted(sizes, reverse=True):
        total += sizes[k]
        if total > CAPACITY:
            break
        lowest = k
    rows = often.select("key", level.alias("level")).where(F.col("level") >= lowest).toArrow()  # at most CAPACITY rows
    tiers = np.minimum(rows["level"].to_numpy().astype(np.int64) - lowest + 1, 255).astype(np.uint8)
    return Tiers(rows["key"].to_numpy().view(np.uint64), tiers)


# ---------------------------------------------------------------- Bloom filters


def _bits(keys: np.ndarray) -> Iterator[np.ndarray]:
    mixed = mix64(keys)
    for k in range(3):
        yield (mixed >> np.uint64(19 * k)) & np.uint64((1 << BITS) - 1)


def _bit_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        at = np.unique(np.concatenate(list(_bits(batch.column(0).to_numpy().view(np.uint64)))))
        part = (at >> np.uint64(20)).astype(np.int64)
        names, first = np.unique(part, return_index=True)
        runs = np.split((at & np.uint64((1 << 20) - 1)).astype(np.uint32), first[1:]) if len(at) else []
        yield pa.RecordBatch.from_pydict({"part": pa.array(names, pa.int64()), "bits": pa.array([r.tobytes() for r in runs], pa.binary())})


def _bit_map(key: tuple, group: pa.Table) -> pa.Table:
    on = np.zeros(1 << 20, bool)
    for x in group["bits"]:
        on[np.frombuffer(x.as_py(), np.uint32)] = True
    return pa.table({"part": pa.array([key[0].as_py()], pa.int64()), "map": pa.array([np.packbits(on, bitorder="little").tobytes()], pa.binary())})


def bloom(keys: DataFrame) -> np.ndarray:
    """keys: one column of longs.  2**BITS bits as bytes, whatever the number of keys."""
    maps = keys.mapInArrow(_bit_rows, "part long, bits binary").groupBy("part").applyInArrow(_bit_map, "part long, map binary").toArrow()
    out = np.zeros(1 << (BITS - 3), np.uint8)
    for part, data in zip(maps["part"].to_pylist(), maps["map"], strict=True):
        out[part << 17 : (part + 1) << 17] = np.frombuffer(data.as_py(), np.uint8)
    return out


def maybe_in(filter_: np.ndarray, keys: np.ndarray) -> np.ndarray:
    ok = np.ones(len(keys), bool)
    for at in _bits(keys):
        ok &= (filter_[(at >> np.uint64(3)).astype(np.int64)] >> (at & np.uint64(7)).astype(np.uint8)) & 1 == 1
    return ok


# ---------------------------------------------------------------- signatures


def _signatures(width: int, num: int, den: int, held, id_type: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tiers = held.value
        for batch in batches:
            rows, sizes, keys, typical, prefixes = [], [], [], [], []
            for row, s in shingle_sets(batch["text"], width):
                n = len(s)
                rows.append(row)
                sizes.append(n)
                keys.append(xxhash.xxh64_intdigest(s.tobytes()) - (1 << 63) if n else None)
                if n * den < num * (n + 1):  # no other set can come near enough
                    typical.append(0)
                    prefixes.append(np.empty(0, np.uint64))
                    continue
                t = tiers.of(s)
                typical.append(int(np.count_nonzero(t)))
                p = n - -(-num * n // den) + 1
                prefixes.append(s[np.argsort(t, kind="stable")[:p]])
            ends = np.concatenate([[0], np.cumsum([len(p) for p in prefixes])]).astype(np.int32)
            flat = np.concatenate(prefixes).view(np.int64) if prefixes else np.empty(0, np.int64)
            yield pa.RecordBatch.from_arrays(
                [batch["doc_id"].take(pa.array(rows, pa.int64())), batch["text_key"].take(pa.array(rows, pa.int64())), pa.array(sizes, pa.int64()), pa.array(keys, pa.int64()), pa.array(typical, pa.int64()), pa.ListArray.from_arrays(pa.array(ends), pa.array(flat))],
                ["doc_id", "text_key", "n", "class", "typical", "prefix"],
            )

    return run


def _meeting(held_filter):
    """(shingle, pos, class, n, typical) of the prefix shingles that pass the filter."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        filter_, seen = held_filter.value, set()
        for batch in batches:
            flat, ends = _flat(batch["prefix"])
            fresh = []
            for c in batch["class"].to_pylist():
                fresh.append(c not in seen)
                seen.add(c)
            sizes = np.diff(ends)
            owner = np.repeat(np.arange(len(sizes)), sizes)
            pos = np.arange(len(flat)) - np.repeat(ends[:-1], sizes)
            ok = np.array(fresh, bool)[owner]
            ok[ok] = maybe_in(filter_, flat[ok] >> np.uint64(16))
            owner = owner[ok]
            whole = {"shingle": flat[ok].view(np.int64), "pos": pos[ok].astype(np.int64)} | {c: batch[c].take(pa.array(owner)) for c in ("class", "n", "typical")}
            yield pa.RecordBatch.from_pydict(whole)

    return run


def _sets(width: int, held, held_filter):
    """(class, data) of texts whose id passes the filter: the set's shingles, frequent first, big-endian."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tiers, filter_ = held.value, held_filter.value
        for batch in batches:
            batch = batch.filter(pa.array(maybe_in(filter_, batch["id"].to_numpy().view(np.uint64))))
            keys, data = [], []
            for _, s in shingle_sets(batch["text"], width):
                if len(s):
                    keys.append(xxhash.xxh64_intdigest(s.tobytes()) - (1 << 63))
                    data.append(s[np.argsort(tiers.of(s), kind="stable")][::-1].astype(">u8").tobytes())
                if len(keys) >= 512:
                    yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array(data, pa.binary())], ["class", "data"])
                    keys, data = [], []
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array(data, pa.binary())], ["class", "data"])

    return run


# ---------------------------------------------------------------- the tree


def tree_matches(probe: np.ndarray, sets: list[bytes], num: int, den: int) -> tuple[list[int], int]:
    """Which sets reach num/den Jaccard with the probe, and how many shingles were read.

    sets: big-endian shingles in the reverse global order, as the probe.
    """
    inside = np.sort(probe)
    order = sorted(range(len(sets)), key=sets.__getitem__)
    path, overlap = np.empty(0, np.uint64), np.zeros(1, np.int64)  # overlap[d]: matches above depth d
    known = 0  # depth to which `overlap` has been worked out
    found, read = [], 0
    for i in order:
        s = np.frombuffer(sets[i], ">u8").astype(np.uint64)
        n = len(s)
        need = -(-num * (len(probe) + n) // (num + den))
        m = min(len(path), n)
        differ = np.flatnonzero(path[:m] != s[:m])
        known = min(known, int(differ[0]) if len(differ) else m)
        path = s
        counts = [overlap[: known + 1]]
        at, got = known, int(overlap[known])
        while at < n and got + n - at >= need:  # else nothing below this node can reach the threshold
            part = s[at : at + 64]
            place = np.minimum(np.searchsorted(inside, part), len(inside) - 1)
            sums = got + np.cumsum(inside[place] == part)
            counts.append(sums)
            at, got = at + len(part), int(sums[-1])
            read += len(part)
        overlap, known = np.concatenate(counts), at
        if at == n and got >= need:
            found.append(i)
    return found, read


def _compare(num: int, den: int):
    def run(key: tuple, group: pa.Table) -> pa.Table:
        is_probe = group["probe"].to_numpy()
        rows = {c: k for k, c in enumerate(group["class"].to_pylist()) if not is_probe[k]}  # repeated ids bring a set twice
        found: list[int] = []
        if rows and is_probe.any():
            probe = np.frombuffer(group["data"][int(is_probe.argmax())].as_py(), ">u8").astype(np.uint64)
            found, _ = tree_matches(probe, group["data"].take(pa.array(list(rows.values()))).to_pylist(), num, den)
        names = list(rows)
        return pa.table({"a": pa.array([key[0].as_py()] * len(found), pa.int64()), "b": pa.array([names[i] for i in found], pa.int64())})

    return run


def compare(docs: DataFrame, classes: DataFrame, pairs: DataFrame, width: int, num: int, den: int, held) -> DataFrame:
    """The pairs (a, b, size of b) of classes that link.  Sets are made again from the texts of the classes concerned.

    A set travels to its class's requests, and with each of them to the chunk that asked.
    """
    active = pairs.select(F.col("a").alias("class")).union(pairs.select("b")).distinct()
    wanted = active.join(classes.select("class", "rep"), "class").select(F.xxhash64("rep"))
    held_filter = docs.sparkSession.sparkContext.broadcast(bloom(wanted))
    # size: shingles of b.  Chunks are dealt by hash, so of about these numbers of sets and bytes
    full = F.greatest(F.count("*") / CHUNK, F.sum("size") * 8 / CHUNK_BYTES)
    chunks = pairs.groupBy("a").agg(F.ceil(full).alias("chunks"))
    dealt = materialise(pairs.join(chunks, "a").select("a", "b", F.pmod(F.xxhash64("b"), F.col("chunks")).alias("chunk")), "dealt")
    partners = dealt.select(F.col("b").alias("class"), "a", "chunk", F.lit(False).alias("probe"))
    probes = dealt.select(F.col("a").alias("class"), "a", "chunk", F.lit(True).alias("probe")).distinct()
    made = docs.select(F.xxhash64("doc_id").alias("id"), "text").mapInArrow(_sets(width, held, held_filter), "class long, data binary")
    met = partners.union(probes).hint("merge").join(made, "class")
    dealt_out = met.repartition(parts_for(docs, TASK_BYTES), "a", "chunk")
    links = materialise(dealt_out.groupBy("a", "chunk").applyInArrow(_compare(num, den), "a long, b long"), "links")
    discard(dealt)
    return links


# ---------------------------------------------------------------- components


def components(edges: DataFrame) -> DataFrame:
    """edges (a, b) to (node, root): the smallest node reachable.  Least neighbour and pointer jumping."""
    both = edges.select("a", "b").union(edges.select(F.col("b"), F.col("a"))).where("a <> b").distinct()
    links = materialise(both, "links")
    labels = materialise(links.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.first("a")).alias("root")), "labels")
    while True:
        near = links.join(labels.select(F.col("node").alias("b"), F.col("root").alias("r")), "b").groupBy(F.col("a").alias("node")).agg(F.min("r").alias("r"))
        low = labels.join(near, "node").select("node", F.least("root", "r").alias("to"), F.col("root").alias("was"))
        hop = labels.select(F.col("node").alias("to"), F.col("root").alias("next"))
        new = low.join(hop, "to").select("node", F.least("to", "next").alias("root"), "was")
        new = materialise(new, "labels")
        labels = new.select("node", "root")
        if new.where("root <> was").isEmpty():
            return labels


# ---------------------------------------------------------------- the join


def _near_enough(num: int, den: int) -> Column:
    """Length and place bounds of a pair that shares a shingle: n, pos and n2, pos2."""
    need = F.expr(f"({num} * (n + n2) + {num + den - 1}) div {num + den}")
    lengths = num * F.greatest("n", "n2") <= den * F.least("n", "n2")
    return lengths & (F.least(F.col("n") - F.col("pos"), F.col("n2") - F.col("pos2")) >= need)


def _bands(band: Column, spread: bool) -> Column:
    """The bands in which a set meets sets no smaller than itself: its own and the next."""
    return F.array(band, band + 1) if spread else F.array(band)


def _joined(docs: DataFrame, width: int, percent: int) -> tuple[DataFrame, DataFrame]:
    """(doc_id, n, class, text_key of each document; class, part and component_id of each class)."""
    spark, num, den = docs.sparkSession, percent, 100
    docs = docs.select("doc_id", "text")
    kind = docs.schema["doc_id"].dataType.simpleString()
    held = spark.sparkContext.broadcast(frequent_shingles(docs, width))
    made = docs.select("*", F.xxhash64(F.coalesce("text", F.lit(""))).alias("text_key")).mapInArrow(_signatures(width, num, den, held, kind), f"doc_id {kind}, text_key long, n long, class long, typical long, prefix array<long>")
    signatures = materialise(made, "signatures")
    nonempty = signatures.where("class IS NOT NULL")
    classes = materialise(nonempty.groupBy("class").agg(F.min("doc_id").alias("rep")), "classes")
    shared = counted(nonempty.where(F.size("prefix") > 0).select("class", "prefix"), _prefixes, 2)
    held_filter = spark.sparkContext.broadcast(bloom(shared.select("key")))
    places = nonempty.where(F.size("prefix") > 0).select("class", "n", "typical", "prefix")
    places = places.mapInArrow(_meeting(held_filter), "shingle long, pos long, class long, n long, typical long")
    met = materialise(places.dropDuplicates(["shingle", "class"]), "met")

    centre = F.max(F.struct("typical", "n", "pos", "class")).alias("m")
    centres = materialise(met.groupBy("shingle").agg(centre).select("shingle", F.col("m.class").alias("a"), F.col("m.n").alias("n2"), F.col("m.pos").alias("pos2")), "centres")
    star = met.join(centres, "shingle").where(F.col("class") != F.col("a")).where(_near_enough(num, den)).select("a", F.col("class").alias("b"), F.col("n").alias("size")).distinct()
    first_pairs = materialise(star, "pairs")
    first_links = compare(docs, classes, first_pairs, width, num, den, held)
    first = components(first_links)

    # pairs of different components that still meet
    placed = met.join(first, met["class"] == first["node"], "left").withColumn("part", F.coalesce("root", "class")).drop("node", "root")
    several = materialise(placed.groupBy("shingle").agg(F.min("part").alias("lo"), F.max("part").alias("hi")).where("lo <> hi").select("shingle"), "several")
    band = lambda n: F.floor(F.log(n.cast("double")) / float(np.log(den / num)) * (1 - 1e-12))
    # sizes within num/den of each other lie in one band or in neighbouring ones
    left = materialise(placed.join(several, "shingle").withColumn("band", band(F.col("n")) if num < den else F.col("n")), "left")
    other = left.select("shingle", F.explode(_bands(F.col("band"), num < den)).alias("band"), F.col("class").alias("class2"), F.col("n").alias("n2"), F.col("pos").alias("pos2"), F.col("part").alias("part2"))
    longer = (F.col("n2") < F.col("n")) | ((F.col("n2") == F.col("n")) & (F.col("class2") < F.col("class")))
    crossing = left.join(other, ["shingle", "band"]).where(longer & (F.col("part") != F.col("part2"))).where(_near_enough(num, den))
    rest = crossing.select(F.least("class", "class2").alias("a"), F.greatest("class", "class2").alias("b"), F.when(F.col("class") > F.col("class2"), F.col("n")).otherwise(F.col("n2")).alias("size")).distinct()
    done = first_pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    second_pairs = materialise(rest.join(done, ["a", "b"], "left_anti"), "pairs")
    discard(met, centres, left, several)
    if not second_pairs.isEmpty():
        second = compare(docs, classes, second_pairs, width, num, den, held)
        first = components(first_links.unionByName(second))

    grouped = classes.select("class", "rep").join(first.select(F.col("node").alias("class"), "root"), "class", "left").withColumn("part", F.coalesce("root", "class"))
    smallest = grouped.groupBy("part").agg(F.min("rep").alias("component_id"))
    return signatures, materialise(grouped.join(smallest, "part").select("class", "part", "component_id"), "components")


def jaccard_components(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """docs: doc_id, text.  One row a document: doc_id, n_shingles, component_id."""
    signatures, by_class = _joined(docs, width, percent)
    full = signatures.select("doc_id", "n", "class").join(by_class.drop("part"), "class", "left")
    return full.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"))


def one_of_each(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """One row of docs for each component: that of the smallest doc_id, then of the smallest class of equal sets.

    Rows are known by doc_id and text, so rows that share an id, or have none, are told apart by
    their texts.  Texts without words are in no component with another and all stay.
    """
    signatures, by_class = _joined(docs, width, percent)
    ranked = signatures.select("doc_id", "class", "text_key").join(by_class.select("class", "part"), "class")
    best = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "class", "text_key")).alias("s")
    stay = materialise(ranked.groupBy("part").agg(best).select(F.col("s.doc_id").alias("stay_id"), F.col("s.text_key").alias("stay_key")), "stay")
    # one key for the join and for repeated rows, so that texts move once
    key = lambda text_key: F.xxhash64(F.col("doc_id"), text_key).alias("key")
    stay = stay.select(F.col("stay_id").alias("doc_id"), "stay_key").select(key(F.col("stay_key")), F.col("stay_key").alias("text_key"))
    found = docs.select(F.struct("*").alias("row"), "doc_id", F.xxhash64(F.coalesce("text", F.lit(""))).alias("text_key"))
    worded = found.where(F.col("row.text").rlike(r"[^\x20\x09-\x0D]")).select("row", key(F.col("text_key")), "text_key")
    kept = worded.join(stay, ["key", "text_key"], "left_semi").dropDuplicates(["key", "text_key"])
    return kept.select("row.*").unionByName(docs.where(F.col("text").isNull() | ~F.col("text").rlike(r"[^\x20\x09-\x0D]")))


def op8_prefix_tree_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_components(table(spark, sf_dir, "documents"))


_SQL = r"""
WITH RECURSIVE w AS (SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, CASE WHEN len(w) < 3 THEN array_to_string(w, ' ') ELSE w[i] || ' ' || w[i+1] || ' ' || w[i+2] END AS t
  FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 1, 2))) AS i FROM w WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
p AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM s a JOIN s b ON a.t = b.t AND a.doc_id <> b.doc_id GROUP BY 1, 2),
e AS (SELECT x, y FROM p JOIN n a ON a.doc_id = x JOIN n b ON b.doc_id = y WHERE 100 * c >= 90 * (a.n + b.n - c)),
r AS (SELECT doc_id AS d, doc_id AS o FROM documents UNION SELECT r.d, e.y FROM r JOIN e ON e.x = r.o)
SELECT w.doc_id, coalesce(n.n, 0) AS n_shingles, m.component_id FROM w LEFT JOIN n USING (doc_id) JOIN (SELECT d AS doc_id, min(o) AS component_id FROM r GROUP BY 1) m USING (doc_id)"""

QUERIES = {"op8_prefix_tree_join": op8_prefix_tree_join}
SQL = {"op8_prefix_tree_join": _SQL}
