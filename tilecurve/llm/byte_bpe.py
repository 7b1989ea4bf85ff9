"""Byte-level BPE by dynamic programming over prefixes.

A valid BPE encoding is one in which every two neighbouring tokens, encoded together, stay as
they are.  For each prefix of a piece exactly one token can come last, so the program stores
that token per prefix: appending bytes only extends the table, cutting bytes only shortens it,
and an edit re-encodes from the edited byte until the table agrees with the old one again.

Texts are split by the tokenizer's pattern; a piece that is itself a token is that token.
Null text is empty; an empty text has no tokens.  Texts are encoded whole, however long; a piece
has one valid encoding, so there are no ties.  Repeated rows are encoded alike.  Columns of other
names are ignored.  Pieces are kept in a bounded
cache a worker.  An empty table gives an empty result.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecurve.llm.common import table

CACHED_PIECES = 1_000_000
SHORT = 48
CACHED_CHARS = 64
RANK_FILE = "byte_bpe_50k.tiktoken"


class BytePairs:
    """ranks: token bytes to rank, all 256 single bytes among them."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.bytes_of = {r: t for t, r in ranks.items()}
        self.longest = max(map(len, ranks))
        #: every end of a token, so that the walk back from a prefix's end stops early
        self.ends = {t[i:] for t in ranks for i in range(len(t))}
        #: tokens that merging can arrive at: only these can stand in a valid encoding
        self.valid = {t: r for t, r in ranks.items() if len(t) == 1 or len(self.merged(t)) == 1}
        self._pairs: dict[tuple[int, int], bool] = {}

    def merged(self, data: bytes) -> list[int]:
        """Merges by rank, lowest and leftmost first: the definition, for short strings."""
        parts = [data[i : i + 1] for i in range(len(data))]
        ranks = self.ranks
        while len(parts) > 1:
            best, at = None, -1
            for i in range(len(parts) - 1):
                r = ranks.get(parts[i] + parts[i + 1])
                if r is not None and (best is None or r < best):
                    best, at = r, i
            if best is None:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return [ranks[p] for p in parts]

    def compatible(self, left: int, right: int) -> bool:
        ok = self._pairs.get((left, right))
        if ok is None:
            ok = self.merged(self.bytes_of[left] + self.bytes_of[right]) == [left, right]
            if len(self._pairs) > 500_000:
                self._pairs.clear()
            self._pairs[left, right] = ok
        return ok


class PrefixTable:
    """The last token of every prefix of a growing byte string."""

    def __init__(self, pairs: BytePairs, data: bytes = b""):
        self.pairs, self.data, self.last = pairs, bytearray(), []
        self.append(data)

    def _last_of(self, end: int) -> int:
        p = self.pairs
        back = bytes(self.data[max(0, end - p.longest) : end])
        size, n = len(back), 0
        while n < size and back[size - n - 1 :] in p.ends:
            n += 1
        for n in range(n, 0, -1):
            token = back[size - n :]
            rank = p.valid.get(token)
            if rank is None:
                continue
            if n == end or p.compatible(self.last[end - n - 1], rank):
                return rank
        raise ValueError("a byte has no token")

    def append(self, more: bytes) -> None:
        start = len(self.data)
        self.data += more
        if len(self.data) > SHORT:
            for end in range(start + 1, len(self.data) + 1):
                self.last.append(self._last_of(end))
            return
        # the same search, longest token first, without calls: most pieces are short
        data, last, p = bytes(self.data), self.last, self.pairs
        token, known, unknown = p.valid.get, p._pairs.get, p.compatible
        for end in range(start + 1, len(data) + 1):
            rank = token(data[:end])
            begin = 0
            while rank is None:
                begin += 1
                rank = token(data[begin:end])
                if rank is not None:
                    before = last[begin - 1]
                    ok = known((before, rank))
                    if not (unknown(before, rank) if ok is None else ok):
                        rank = None
            last.append(rank)

    def truncate(self, size: int) -> None:
        del self.data[size:], self.last[size:]

    def replace(self, begin: int, end: int, by: bytes) -> int:
        """Replace bytes begin:end; returns how many prefixes were worked out anew.

        Last tokens after the edit are kept once `longest` of them in a row come out as before:
        later ones depend only on these and on unchanged bytes.
        """
        tail, old = bytes(self.data[end:]), self.last[end:]
        self.truncate(begin)
        self.append(by)
        done, same = len(by), 0
        for k in range(len(tail)):
            self.data.append(tail[k])
            new = self._last_of(len(self.data))
            self.last.append(new)
            done += 1
            same = same + 1 if new == old[k] else 0
            if same >= self.pairs.longest:
                self.data += tail[k + 1 :]
                self.last += old[k + 1 :]
                break
        return done

    def tokens(self) -> list[int]:
        out, end = [], len(self.data)
        while end:
            out.append(self.last[end - 1])
            end -= len(self.pairs.bytes_of[out[-1]])
        return out[::-1]


#: Unicode white space, as the patterns' \\s has it.
SPACE = r"\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
#: Runs that no piece of the public pattern leaves: what stands between white space, with the one
#: space before it, and white space up to the last character before such a run.
RUNS = re.compile(rf" ?[^{SPACE}]+|[{SPACE}]+(?![^{SPACE}])|[{SPACE}]+")


class Encoder:
    """Text to ids and back by pieces.

    With `runs`, texts are first cut into runs that pieces never cross, and whole runs are kept.
    """

    def __init__(self, ranks: dict[bytes, int], pattern: str, runs: re.Pattern | None = None):
        self.pairs = BytePairs(ranks)
        self.split = regex.compile(pattern).findall
        self.runs = runs.findall if runs else None
        self._pieces: dict[str, tuple[int, ...]] = {}
        self._runs: dict[str, tuple[int, ...]] = {}

    @staticmethod
    def _keep(cache: dict[str, tuple[int, ...]], key: str, ids: tuple[int, ...]) -> tuple[int, ...]:
        if len(key) <= CACHED_CHARS:
            if len(cache) >= CACHED_PIECES:
                cache.clear()
            cache[key] = ids
        return ids

    def piece(self, piece: str) -> tuple[int, ...]:
        data = piece.encode()
        rank = self.pairs.ranks.get(data)
        return self._keep(self._pieces, piece, (rank,) if rank is not None else tuple(PrefixTable(self.pairs, data).tokens()))

    def run(self, run: str) -> tuple[int, ...]:
        known = self._pieces.get
        return self._keep(self._runs, run, tuple(i for p in self.split(run) for i in known(p) or self.piece(p)))

    def encode(self, text: str) -> list[int]:
        out: list[int] = []
        known, make, parts = (self._runs.get, self.run, self.runs) if self.runs else (self._pieces.get, self.piece, self.split)
        for p in parts(text):
            out += known(p) or make(p)
        return out

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.pairs.bytes_of.__getitem__, ids))


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(t): int(r) for t, r in (line.split() for line in f if line.strip())}


@lru_cache(maxsize=2)
def encoder(path: str | None, pattern: str | None) -> Encoder:
    """One a worker; without a path the installed public vocabulary."""
    from tilecurve import _tokenizer_assets

    public = pattern is None or pattern == _tokenizer_assets.PATTERN
    return Encoder(read_ranks(path or _tokenizer_assets.path(RANK_FILE)), pattern or _tokenizer_assets.PATTERN, RUNS if public else None)


def encoded(docs: DataFrame, path: str | None = None, pattern: str | None = None, ids: bool = True) -> DataFrame:
    """doc_id with n_tokens, ids_sha256, decoded_sha256 and, if asked for, the ids themselves."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        e = encoder(path, pattern)
        decimal = {i: str(i) for i in e.pairs.bytes_of}
        for batch in batches:
            for at in range(0, len(batch), 256):
                part = batch.slice(at, 256)
                out: dict[str, list] = {"doc_id": [], "n_tokens": [], "ids_sha256": [], "decoded_sha256": [], "ids": []}
                for doc_id, text in zip(part["doc_id"], part["text"], strict=True):
                    found = e.encode(text.as_py() or "")
                    out["doc_id"].append(doc_id.as_py())
                    out["n_tokens"].append(len(found))
                    out["ids_sha256"].append(hashlib.sha256(" ".join(map(decimal.__getitem__, found)).encode()).hexdigest())
                    out["decoded_sha256"].append(hashlib.sha256(e.decode(found)).hexdigest())
                    if ids:
                        out["ids"].append(found)
                types = {"doc_id": part["doc_id"].type, "n_tokens": pa.int64(), "ids_sha256": pa.string(), "decoded_sha256": pa.string(), "ids": pa.list_(pa.int32())}
                yield pa.RecordBatch.from_arrays([pa.array(v, types[k]) for k, v in out.items() if k != "ids" or ids], [k for k in out if k != "ids" or ids])

    kind = docs.schema["doc_id"].dataType.simpleString()
    more = ", ids array<int>" if ids else ""
    return docs.select("doc_id", F.col("text").cast("string").alias("text")).mapInArrow(run, f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string{more}")


def decoded(tokens: DataFrame, path: str | None = None, pattern: str | None = None) -> DataFrame:
    """doc_id, ids to doc_id, data (binary)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        e = encoder(path, pattern)
        for batch in batches:
            data = pa.array([e.decode(x.as_py() or []) for x in batch["ids"]], pa.binary())
            yield pa.RecordBatch.from_arrays([batch["doc_id"], data], ["doc_id", "data"])

    kind = tokens.schema["doc_id"].dataType.simpleString()
    return tokens.select("doc_id", "ids").mapInArrow(run, f"doc_id {kind}, data binary")


def op9_prefix_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encoded(table(spark, sf_dir, "documents"), ids=False)


QUERIES = {"op9_prefix_bpe": op9_prefix_bpe}
SQL: dict[str, str] = {}
