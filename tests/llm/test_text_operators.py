"""Quality rules, language, n-grams, scoring, BPE and packing on awkward documents."""

from __future__ import annotations

import hashlib
import math
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from tilecurve.llm import backoff_lm, byte_bpe, language_id, line_quality, packing, prefix_tree_join
from tilecurve.llm.common import hash_words, text_slices
from tests.llm.conftest import edited, prose

SPLIT = re.compile(r"[^\x20\x09-\x0D]+")


def fold(text: str) -> str:
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in text)


def test_hashes_follow_words():
    texts = ["Ab c\tdé", None, "", "  x ", "ab C dÉ\x0b" + "y" * 9000, "c"]
    got, want = {}, {}
    for i, j, data, offsets in text_slices(pa.array(texts), most=8):
        found = hash_words(data, offsets)
        for k in range(j - i):
            words = SPLIT.findall(fold(texts[i + k] or ""))
            hashes = found.hashes[found.bounds[k] : found.bounds[k + 1]].tolist()
            assert len(words) == len(hashes)
            for w, h in zip(words, hashes, strict=True):
                assert got.setdefault(w, h) == h and want.setdefault(h, w) == w


# ---------------------------------------------------------------- packing


def brute_padding(histogram, buckets):
    lengths = sorted(histogram)
    best = {-1: 0}
    cost = {0: {-1: 0}}
    for k in range(1, buckets + 1):
        cost[k] = {}
        for j in range(len(lengths)):
            options = []
            for i, c in cost[k - 1].items():
                if i < j:
                    options.append(c + sum((lengths[j] - lengths[x]) * histogram[lengths[x]] for x in range(i + 1, j + 1)))
            if options:
                cost[k][j] = min(options)
    del best
    return min(c[len(lengths) - 1] for k, c in cost.items() if k and len(lengths) - 1 in c)


def padding_of(histogram, bounds):
    return sum((min(b for b in bounds if b >= n) - n) * c for n, c in histogram.items())


@pytest.mark.parametrize("seed", range(6))
def test_boundaries_are_optimal(seed):
    rng = random.Random(seed)
    histogram = {rng.randrange(0, 60): rng.randrange(1, 9) for _ in range(rng.randrange(1, 18))}
    for k in (1, 2, 3, 5):
        bounds = packing.optimal_boundaries(list(histogram.items()), k)
        assert len(bounds) <= k and padding_of(histogram, bounds) == brute_padding(histogram, k)


def test_packing(docs, no_docs):
    lengths = packing.token_lengths(docs)
    out = packing.pack(lengths, buckets=4, budget=512).collect()
    assert Counter((r["doc_id"], r["n_tokens"]) for r in out) == Counter(tuple(r) for r in lengths.collect())
    batches = defaultdict(list)
    for r in out:
        assert r["padding"] == r["boundary"] - r["n_tokens"] >= 0
        batches[r["bucket"], r["batch"]].append(r)
    per_bucket = defaultdict(set)
    for (bucket, batch), members in batches.items():
        width = max(1, 512 // max(1, members[0]["boundary"]))
        assert sorted(r["slot"] for r in members) == list(range(len(members))) and len(members) <= width
        per_bucket[bucket].add((batch, len(members) == width))
    for found in per_bucket.values():
        assert sorted(b for b, _ in found) == list(range(len(found)))
        assert all(full for b, full in found if b < len(found) - 1)
    assert packing.pack(packing.token_lengths(no_docs)).count() == 0
    assert packing.optimal_boundaries([]) == []


# ---------------------------------------------------------------- quality


def brute_quality(rows):
    """Measures and verdicts by plain Python; rows as in the fixture."""
    norm = lambda line: re.sub(r"[\x20\x09\x0B-\x0D]+", " ", line).strip(" ").lower()
    seen, hosts = defaultdict(set), Counter()
    for r in rows:
        hosts[r[3] or ""] += 1
        for x in (r[1] or "").split("\n"):
            if norm(x):
                seen[r[3] or "", norm(x)].add(r[1])
    out = []
    for r in rows:
        text = r[1] or ""
        words = SPLIT.findall(text)
        windows = Counter(tuple(words[i : i + 3]) for i in range(len(words) - 2))
        covered = {i + k for i in range(len(words) - 2) if windows[tuple(words[i : i + 3])] > 1 for k in range(3)}
        lines = [x for x in text.split("\n") if SPLIT.search(x)]
        failed = len(words) < 50 or 100 * len(covered) > 50 * len(words)
        host = r[3] or ""
        bad = {x for x in map(norm, lines) if len(seen[host, x]) > max(10, 0.01 * hosts[host])}
        lost = sum(len(SPLIT.findall(x)) for x in lines if norm(x) in bad)
        kept = not failed and 100 * lost <= 50 * len(words)
        left = text if not bad else "\n".join(x for x in text.split("\n") if norm(x) not in bad)
        out.append(((r[0], len(words), sum(map(len, words)), sum(text.count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), len(covered), failed, lost, kept), left))
    return out


def test_line_quality(docs, rows, no_docs):
    want = brute_quality(rows)
    got = line_quality.judged(docs).collect()
    columns = ("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "words_removed", "kept")
    assert Counter(tuple(r[c] for c in columns) for r in got) == Counter(x for x, _ in want)
    assert any(x[7] for x, _ in want) and any(not x[6] and not x[8] for x, _ in want)
    assert line_quality.judged(no_docs).count() == 0 and line_quality.cleaned(no_docs).count() == 0


def test_lines_are_removed(docs, rows):
    want = Counter((x[0], left) for x, left in brute_quality(rows) if x[8])
    got = line_quality.cleaned(docs)
    assert got.columns == docs.columns
    assert Counter((r["doc_id"], r["text"]) for r in got.collect()) == want
    assert all(r["n_chars"] == len(r["text"]) and r["score"] == "z" for r in got.collect())


def test_copies_do_not_make_lines_frequent(spark):
    rng = random.Random(3)
    text = prose(rng, "aa", 120)
    copies = spark.createDataFrame([(k, text, "h") for k in range(300)], "doc_id bigint, text string, source string")
    assert line_quality.judged(copies).where("NOT kept").count() == 0


def frequent(spark, rows, **limits):
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, source string")
    return sorted(r["docs"] for r in line_quality.frequent_lines(docs, **limits).collect())


def test_every_distinct_document_counts(spark):
    rng = random.Random(5)
    common = [prose(rng, "bb", 12) for _ in range(6)]
    own = [prose(rng, "aa", 60).replace("\n", " ") for _ in range(300)]
    assert frequent(spark, [(k, "\n".join([*common, own[k]]), "h") for k in range(200)]) == [200] * 6
    # a banner that most documents share does not hide the line that all of them hold
    rows = [(k, "\n".join(["subscribe to our newsletter today", common[0], own[k]][k % 7 == 0 :]), "h") for k in range(300)]
    assert frequent(spark, [(k, t if "subscribe" in t else "Subscribe  to our newsletter TODAY\n" + own[k], s) for k, t, s in rows]) == [257, 300]
    # made only of common lines: all different, all depleted
    docs = spark.createDataFrame([(k, "\n".join(rng.sample(common, 5) + [f"{k}"]), "h") for k in range(100)], "doc_id bigint, text string, source string")
    assert line_quality.judged(docs).where("kept").count() == 0


def test_limit_stays_a_share_of_large_hosts(spark):
    rows = [(k, f"own {k}\nshared line" if k < 1100 else f"own {k}", "h") for k in range(1300)]
    assert frequent(spark, rows, share=0.9) == [] and frequent(spark, rows, share=0.8) == [1100]
    assert frequent(spark, rows, floor_docs=1100, share=0.1) == [] and frequent(spark, rows, floor_docs=1099, share=0.1) == [1100]


# ---------------------------------------------------------------- language


def test_languages_of_held_out_documents(docs, rows, no_docs):
    model = language_id.learn(docs.where("doc_id % 5 <> 0"))
    assert model.languages == ("aa", "bb", "cc")
    got = language_id.identify(docs, model).collect()
    assert len(got) == len(rows)
    by_id = {r["doc_id"]: r for r in got}
    held = [r for r in rows if r[0] is not None and r[0] % 5 == 0 and r[2] and r[1] and len(r[1]) > 200]
    right = sum(by_id[r[0]]["lang_pred"] == r[2] for r in held)
    assert right >= 0.9 * len(held)
    for r in rows:
        if not any(c.isalpha() for c in r[1] or ""):
            assert any(g["lang_pred"] == "und" and g["score"] == 0 for g in got if g["doc_id"] == r[0])
    assert all(0 <= g["score"] <= 1 for g in got)
    assert language_id.identify(no_docs, model).count() == 0
    blank = language_id.learn(no_docs)
    assert {r["lang_pred"] for r in language_id.identify(docs, blank).collect()} == {"und"}


def test_grams_lie_inside_texts():
    texts = pa.array(["Ab ñ", "", "12 cd", None, "É"])
    seen = defaultdict(list)
    for i, _, data, offsets in text_slices(texts):
        *found, (letters, _) = language_id.grams(data, offsets, (2,))
        for h, o in zip(*found[0], strict=True):
            seen[i + int(o)].append(int(h))
    assert letters.tolist() == [3, 0, 2, 0, 1]
    # " ab ñ " has 5 pairs, " cd " 3, " é " 2
    assert {k: len(v) for k, v in seen.items()} == {0: 5, 2: 3, 4: 2}


def test_filter_has_no_false_negatives(docs):
    model = language_id.learn(docs)
    names = model.languages
    exact = defaultdict(lambda: [0] * len(names))
    total = Counter()
    for r in docs.where("lang IS NOT NULL AND text IS NOT NULL").collect():
        total[r["lang"]] += 1
        for _, _, data, offsets in text_slices(pa.array([r["text"]]), 1 << 30):
            *found, _ = language_id.grams(data, offsets)
            for g in set(np.concatenate([h for h, _ in found]).tolist()):
                exact[g][names.index(r["lang"])] += 1
    for g, counts in exact.items():
        shares = [c / total[n] for c, n in zip(counts, names, strict=True)]
        want = sum(1 << k for k, s in enumerate(shares) if s >= language_id.LEAST_SHARE and s >= language_id.LEAST_RATIO * max(shares))
        mask = int(model.languages_of(np.array([g], np.uint64))[0])
        assert mask & want == want
    assert (model.rates < 0.05).all()


def test_every_label_is_learned(spark):
    rng = random.Random(8)
    text = lambda k: " ".join("".join(chr(0x4E00 + 8 * k + rng.randrange(8)) for _ in range(4)) for _ in range(60))
    docs = spark.createDataFrame([(3 * k + x, text(k), f"l{k:03}") for k in range(130) for x in range(3)], "doc_id bigint, text string, lang string")
    model = language_id.learn(docs)
    assert len(model.languages) == 130 and len(model.masks) == 3
    assert language_id.identify(docs, model).where("lang_pred <> lang").count() == 0


def plain_grams(text):
    """The n-grams of a text, by plain Python; letters in lower case, runs of all else one space."""
    low = lambda c: c.lower() if len(c.lower()) == 1 else c
    flat = re.sub(" +", " ", " " + "".join(low(c) if c.isalpha() else " " for c in text) + " ")
    return [flat[i : i + w] for w in language_id.WIDTHS for i in range(len(flat) - w + 1)]


def plain_hash(gram):
    top = (1 << 64) - 1
    h = (ord(gram[0]) + len(gram) * 0x9E3779B97F4A7C15) & top
    for c in gram[1:]:
        h = (h * 0x100000001B3 + ord(c)) & top
    for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        h = ((h ^ (h >> shift)) * factor) & top
    return h ^ (h >> 31)


def test_decisions_against_plain_python(spark, docs, rows):
    """Masks from exact counts, n-grams one by one, shares corrected and compared without arrays."""
    small = 1 << 11  # many false positives
    learned = [r for r in rows if r[2] is not None and r[1] is not None and r[0] is not None and r[0] % 5 and len(r[1]) < 60000]
    model = language_id.learn(docs.where("doc_id % 5 <> 0 AND length(text) < 60000"), slots=small)
    names = sorted({r[2] for r in learned})
    total, held = Counter(r[2] for r in learned), defaultdict(Counter)
    for r in learned:
        for g in set(plain_grams(r[1])):
            held[g][r[2]] += 1
    bits = [[0] * small for _ in names]
    places = lambda h: [(h + k * ((h >> 32) | 1)) % (1 << 64) % small for k in range(language_id.HASHES)]
    for g, by in held.items():
        shares = {n: c / total[n] for n, c in by.items()}
        for n, x in shares.items():
            if x >= language_id.LEAST_SHARE and x >= language_id.LEAST_RATIO * max(shares.values()):
                for at in places(plain_hash(g)):
                    bits[names.index(n)][at] = 1
    rates = [(sum(b) / small) ** language_id.HASHES for b in bits]
    assert model.languages == tuple(names) and np.allclose(model.rates, rates) and max(rates) > 0.01
    got = {(r["doc_id"], r["text"]): r for r in language_id.identify(docs, model).collect()}
    for r in rows:
        text, row = r[1] or "", got[r[0], r[1]]
        grams_ = plain_grams(text)
        if len(text) > 9000:
            continue
        if not any(c.isalpha() for c in text):
            assert (row["lang_pred"], row["score"]) == ("und", 0)
            continue
        found = [sum(all(b[at] for at in places(plain_hash(g))) for g in grams_) / len(grams_) for b in bits]
        shares = [max(0.0, (f - p) / (1 - p)) for f, p in zip(found, rates, strict=True)]
        best = max(range(len(names)), key=lambda k: (shares[k], -k))
        assert row["lang_pred"] == names[best] and abs(row["score"] - shares[best] / max(1e-12, sum(shares))) < 1e-9


# ---------------------------------------------------------------- scoring


def test_scores(docs, rows, no_docs):
    train = lambda i: zlib.crc32(str("" if i is None else i).encode()) % 5 != 1
    tokens = lambda t: [*SPLIT.findall(fold(t or "")), None]
    one, two, starts = Counter(), Counter(), 0
    for r in rows:
        if train(r[0]):
            w = tokens(r[1])
            one.update(w)
            two.update(zip(["<s>", *w[:-1]], w, strict=True))
            starts += 1
    n = sum(one.values())
    z = n + 0.5 * (len(one) + 1)
    want = Counter()
    for r in rows:
        w, base, score, last = tokens(r[1]), 0.0, 0.0, "<s>"
        for t in w:
            base += math.log10((one[t] + 0.5) / z)
            context = starts if last == "<s>" else one[last]
            score += math.log10((two[last, t] + 100 * (one[t] + 0.5) / z) / (context + 100))
            last = t
        want[r[0], not train(r[0]), len(w), sum(one[t] > 0 for t in w), n, f"{base:.6g}", f"{score:.6g}"] += 1
    marked = docs.withColumn("train", F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % 5 != 1)
    for size in (2000, 4 << 20):
        got = backoff_lm.score(marked, pack_bytes=size).collect()
        assert Counter((r[0], r[1], r[2], r[3], r[4], f"{r[5]:.6g}", f"{r[6]:.6g}") for r in got) == want
    assert backoff_lm.score(no_docs.withColumn("train", F.lit(True))).count() == 0
    alone = backoff_lm.score(docs.limit(3).withColumn("train", F.lit(False))).collect()
    assert all(r["n_known"] == 0 and abs(r["score"] - r["base_score"]) < 1e-9 and r["base_score"] == 0 for r in alone)


def automaton(texts, order, strength):
    """The automaton of a pack of (text, train) rows and what it was compiled from."""
    raw = [t.encode() for t, _ in texts]
    offsets = np.concatenate([[0], np.cumsum([len(t) for t in raw])])
    pack = backoff_lm.Pack(np.frombuffer(b"".join(raw), np.uint8), offsets, np.array([x for _, x in texts]), order)
    real = pack.keys[0] != backoff_lm.BEGIN
    z = pack.counts[0][real].sum() + 0.5 * ((pack.counts[0][real] > 0).sum() + 1)
    return pack, backoff_lm.Automaton(pack, pack.counts, strength, z), z


@pytest.mark.parametrize("order", [2, 3, 4])
def test_states_are_distributions(order):
    """At every state reached, the weights of all words, the end and one unknown word add up to one, taken along arcs and failure arcs."""
    learned = ["a b a c", "b a", "c c a b", ""]
    words = ["a", "b", "c", None, "unseen"]
    prefixes = ["", "a", "b a", "c c a", "a b a", "unseen", "a unseen"]
    probes = [f"{p} {w or ''}".strip() for p in prefixes for w in words]
    pack, auto, z = automaton([(t, True) for t in learned] + [(t, False) for t in probes + prefixes], order, 2.0)
    scores = auto.walk(pack)[len(learned) :]
    for k, p in enumerate(prefixes):
        # every probe ends with an end token: what it costs after the word is taken off by walking one further
        total = 0.0
        for j, w in enumerate(words):
            at = len(learned) + k * len(words) + j
            last = pack.bounds[at + 1] - 1 - (w is not None)
            total += 10 ** step_weight(auto, pack, at, last)
        assert abs(total - 1) < 1e-9
    assert len(scores) == len(probes) + len(prefixes)


def step_weight(auto, pack, text, token):
    """log10 weight of one token of a text, by following arcs and failure arcs from the text's first state."""
    depth, state = (auto.order - 1 if auto.begun else 0), -1
    weight = 0.0
    for at in range(int(pack.bounds[text]), token + 1):
        weight = 0.0
        while depth and not auto.seen[depth][pack.places[depth][at]]:
            weight += float(auto.fails[depth][state])
            state = int(auto.links[depth][state])
            depth -= 1
        arc = int(pack.places[depth][at])
        weight += float(auto.arcs[depth][arc])
        if not auto.seen[0][pack.places[0][at]]:
            depth = 0
        elif depth < auto.order - 1:
            depth, state = depth + 1, arc
        else:
            state = int(pack.places[max(depth - 1, 0)][at])
    return weight


def test_walk_follows_single_arcs():
    rng = random.Random(4)
    texts = [(" ".join(rng.choice("abcde") for _ in range(rng.randrange(0, 14))), k % 3 > 0) for k in range(25)]
    for order in (2, 3, 4):
        pack, auto, _ = automaton(texts, order, 3.0)
        for k, score in enumerate(auto.walk(pack)):
            steps = [step_weight(auto, pack, k, at) for at in range(int(pack.bounds[k]), int(pack.bounds[k + 1]))]
            assert abs(sum(steps) - score) < 1e-9


def test_higher_orders_help(docs):
    marked = docs.withColumn("train", F.col("doc_id") % 5 != 1)
    total = lambda order: backoff_lm.score(marked, order=order).agg(F.sum("score")).first()[0]
    one, two, three = total(1), total(2), total(3)
    assert one < two < three


@pytest.mark.parametrize("order", [1, 3, 4])
def test_walk_equals_interpolated_counts(spark, order):
    rng = random.Random(order)
    texts = [(k, " ".join(rng.choice("abcdef") for _ in range(rng.randrange(0, 30))), k % 3 != 0) for k in range(40)]
    tokens = lambda t: [*t.split(), "</s>"]
    grams, contexts = Counter(), Counter()
    for _, t, train in texts:
        w = ["<s>"] * (order - 1) + tokens(t)
        for i in range(order - 1, len(w)) if train else ():
            for k in range(order):
                grams[tuple(w[i - k : i + 1])] += 1
                contexts[tuple(w[i - k : i])] += 1
    z = contexts[()] + 0.5 * (sum(len(g) == 1 for g in grams) + 1)
    df = spark.createDataFrame(texts, "doc_id bigint, text string, train boolean")
    got = {r["doc_id"]: r["score"] for r in backoff_lm.score(df, order=order, strength=3.0).collect()}
    for i, t, _ in texts:
        w, want = ["<s>"] * (order - 1) + tokens(t), 0.0
        for at in range(order - 1, len(w)):
            p = (grams[w[at],] + 0.5) / z
            for k in range(1, order):
                h = tuple(w[at - k : at])
                p = (grams[*h, w[at]] + 3 * p) / (contexts[h] + 3)
            want += math.log10(p)
        assert abs(got[i] - want) < 1e-6


def test_query_scores_by_order_three(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", (F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 != 1).alias("train"))
    by_id = lambda df: {r["doc_id"]: round(r["score"], 6) for r in df.collect()}
    assert by_id(backoff_lm.op7_backoff_automaton(spark, sf_dir)) == by_id(backoff_lm.score(docs, order=3))


# ---------------------------------------------------------------- n-gram Jaccard join


def shingles(text, width):
    words = SPLIT.findall(fold(text or ""))
    if not words:
        return frozenset()
    return frozenset(tuple(words[i : i + width]) for i in range(len(words) - width + 1)) or frozenset([tuple(words)])


def brute_components(pairs, width, percent):
    """pairs: (doc_id, text).  Component by doc position."""
    sets = [shingles(t, width) for _, t in pairs]
    root = list(range(len(pairs)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(sets)):
        for b in range(a):
            if sets[a] and sets[b]:
                both = len(sets[a] & sets[b])
                if 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both):
                    root[find(a)] = find(b)
    least = {}
    for k, (i, _) in enumerate(pairs):
        if i is not None:
            least[find(k)] = min(i, least.get(find(k), i))
    return Counter((i, len(sets[k]), least.get(find(k), i)) for k, (i, _) in enumerate(pairs))


@pytest.mark.parametrize(("width", "percent"), [(3, 90), (5, 80)])
def test_components(docs, rows, width, percent):
    got = Counter(tuple(r) for r in prefix_tree_join.jaccard_components(docs, width, percent).collect())
    assert got == brute_components([(r[0], r[1]) for r in rows], width, percent)


def test_components_of_a_large_near_group(spark):
    rng = random.Random(11)
    base = prose(rng, "aa", 90)
    texts = [(k, edited(rng, base, rng.choice((0, 0.01, 0.02, 0.04)))) for k in range(160)]
    texts += [(200 + k, edited(rng, texts[k][1], 0.01)) for k in range(60)]
    df = spark.createDataFrame(texts, "doc_id bigint, text string")
    got = Counter(tuple(r) for r in prefix_tree_join.jaccard_components(df).collect())
    assert got == brute_components(texts, 3, 90)


def test_tree_matches_equal_brute_force():
    rng = np.random.default_rng(5)
    base = rng.permutation(400)[:120].astype(np.uint64)
    sets = []
    for _ in range(60):
        keep = base[rng.random(120) > rng.choice((0.0, 0.03, 0.1, 0.5))]
        sets.append(np.unique(np.concatenate([keep, rng.integers(1000, 2000, rng.integers(0, 9)).astype(np.uint64)])))
    data = [s[::-1].astype(">u8").tobytes() for s in sets]
    for num in (50, 80, 90, 100):
        found, read = prefix_tree_join.tree_matches(sets[0][::-1], data, num, 100)
        want = [i for i, s in enumerate(sets) if 100 * len(np.intersect1d(s, sets[0])) >= num * len(np.union1d(s, sets[0]))]
        assert sorted(found) == want and read <= sum(map(len, sets))


def test_one_of_each(docs, rows, no_docs):
    stay = prefix_tree_join.one_of_each(docs)
    assert stay.columns == docs.columns
    want = {c for _, _, c in brute_components([(r[0], r[1]) for r in rows], 5, 80) if c is not None}
    got = [r["doc_id"] for r in stay.collect()]
    assert Counter(got) == Counter(want)
    assert prefix_tree_join.jaccard_components(no_docs).count() == 0


def test_rows_that_share_an_id_are_told_apart(spark):
    rng = random.Random(21)
    a, b, c, d = (prose(rng, "aa", 90) for _ in range(4))
    rows = [(5, a, 1), (5, b, 2), (3, b, 3), (7, c, 4), (7, c, 5), (None, c, 6), (None, d, 7), (None, d, 8), (None, "", 9), (None, None, 10), (4, " ", 11), (4, " ", 12)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, class int")
    got = prefix_tree_join.one_of_each(df)
    assert got.columns == df.columns
    kept = Counter((r["doc_id"], r["text"]) for r in got.collect())
    assert kept == Counter([(5, a), (3, b), (7, c), (None, d), (None, ""), (None, None), (4, " "), (4, " ")])


def test_sets_of_all_sizes_meet_in_their_bands(spark, monkeypatch):
    """Chains of ever longer sets, joined only through pairs that the first round does not compare."""
    monkeypatch.setattr(prefix_tree_join, "CHUNK_BYTES", 4000)
    rng = random.Random(31)
    texts = []
    for k in range(12):
        base = prose(rng, "bb", 40 + 60 * k).split()
        for cut in range(6):
            drop = rng.randrange(len(base) // 9 + 1)
            texts.append((len(texts), " ".join(base[drop:] if cut % 2 else base[: len(base) - drop])))
    df = spark.createDataFrame(texts, "doc_id bigint, text string")
    for width, percent in ((3, 90), (2, 100), (5, 60)):
        got = Counter(tuple(r) for r in prefix_tree_join.jaccard_components(df, width, percent).collect())
        assert got == brute_components(texts, width, percent)


# ---------------------------------------------------------------- byte pairs


@pytest.fixture(scope="module")
def bpe():
    return byte_bpe.encoder(None, None)


@pytest.fixture(scope="module")
def reference():
    from tilecurve import _tokenizer_assets
    import tiktoken

    ranks = byte_bpe.read_ranks(_tokenizer_assets.path(byte_bpe.RANK_FILE))
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_ids_equal_the_library(bpe, reference):
    rng = random.Random(1)
    alphabet = "aabcdeé 1's\t\n\r \x1c\xa0\x85​.,!?漢😀ABthe in  "
    for _ in range(1500):
        text = "".join(rng.choice(alphabet) for _ in range(rng.randrange(70)))
        ids = bpe.encode(text)
        assert ids == reference.encode_ordinary(text) and bpe.decode(ids) == text.encode()


def test_appends_and_edits(bpe):
    rng = random.Random(2)
    text = ("the quick brown fox " * 40).encode()
    t = byte_bpe.PrefixTable(bpe.pairs, text)
    again = byte_bpe.PrefixTable(bpe.pairs)
    for k in range(0, len(text), 7):
        again.append(text[k : k + 7])
    assert again.last == t.last
    work = 0
    for _ in range(60):
        i = rng.randrange(len(t.data) + 1)
        j = min(len(t.data), i + rng.randrange(6))
        by = rng.choice([b"", b"x", b" the", b"ox b"])
        changed = bytearray(t.data)
        changed[i:j] = by
        work += t.replace(i, j, by)
        assert bytes(t.data) == bytes(changed) and t.last == byte_bpe.PrefixTable(bpe.pairs, bytes(changed)).last
    assert work < 60 * 300


def test_encoded_and_decoded(docs, rows, no_docs, reference):
    out = byte_bpe.encoded(docs).collect()
    want = Counter()
    for r in rows:
        ids = reference.encode_ordinary(r[1] or "")
        want[r[0], len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256((r[1] or "").encode()).hexdigest()] += 1
    assert Counter((r["doc_id"], r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) for r in out) == want
    back = byte_bpe.decoded(byte_bpe.encoded(docs)).collect()
    assert Counter((r["doc_id"], bytes(r["data"])) for r in back) == Counter((r[0], (r[1] or "").encode()) for r in rows)
    assert byte_bpe.encoded(no_docs).count() == 0
