from __future__ import annotations

import random

import pytest

SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint, host string, class string, bucket string, score string"

VOWELS, TAILS = "aeiou", ["n", "r", "st", "l", "m"]


def word(rng: random.Random, lang: str) -> str:
    heads = {"aa": ["th", "w", "sh", "b"], "bb": ["sch", "k", "z", "pf"], "cc": ["qu", "gl", "ñ", "ch"]}[lang]
    return "".join(rng.choice(heads) + rng.choice(VOWELS) + rng.choice(TAILS) for _ in range(rng.randrange(1, 4)))


def prose(rng: random.Random, lang: str, n: int) -> str:
    words = [word(rng, lang) for _ in range(n)]
    lines = [" ".join(words[i : i + 12]) for i in range(0, n, 12)]
    return "\n".join(lines)


def edited(rng: random.Random, text: str, share: float) -> str:
    words = text.split(" ")
    for i in range(len(words)):
        if rng.random() < share:
            words[i] = "edit" + str(rng.randrange(10**6))
    return " ".join(words)


def corpus_rows() -> list[tuple]:
    """Plain, copied, edited, short, empty, null, long and repeated documents, with clashing columns."""
    rng = random.Random(7)
    rows, n = [], 0

    def add(text, lang, source="s0"):
        nonlocal n
        rows.append((n, text, lang, source, len(text) if text is not None else None, "x", "y", None, "z"))
        n += 1

    for k in range(120):
        lang = ("aa", "bb", "cc")[k % 3]
        add(prose(rng, lang, rng.randrange(60, 200)), lang, f"s{k % 4}" if k % 3 else "s0")
    base = prose(rng, "aa", 150)
    for _ in range(12):
        add(base, "aa")
    for k in range(30):
        add(edited(rng, base, 0.004 * (k % 8)), "aa")
    banners = [" ".join(word(rng, "cc") for _ in range(8)) for _ in range(10)]
    for k in range(40):
        lang = ("aa", "bb")[k % 2]
        some = [banners[(k + 3 * x) % 10] for x in range(5)]
        add("\n".join([some[0], prose(rng, lang, 80), some[1].upper(), *some[2:], prose(rng, lang, 40)]), lang, "hot")
    for _ in range(6):
        add("\n".join(["  " + x for x in banners] + [prose(rng, "bb", 12)]), "bb", "hot")
    add(None, "aa")
    add("", "bb")
    add("  \n\t ", None)
    add("one", "aa")
    add("one two", "aa", None)
    add("!!! 123 ...", "cc")
    add("A b C d e f g h i j", None)
    add(prose(rng, "bb", 20000), "bb")
    add("x" * 50000, "aa")
    add("the the the the the the " * 20, "aa")
    rows.append(rows[3])  # a repeated row
    rows.append((None, *rows[5][1:]))  # a row without an id
    return rows


@pytest.fixture(scope="session")
def rows() -> list[tuple]:
    return corpus_rows()


@pytest.fixture(scope="session")
def docs(spark, rows):
    return spark.createDataFrame(rows, SCHEMA).repartition(3).cache()


@pytest.fixture(scope="session")
def no_docs(spark):
    return spark.createDataFrame([], SCHEMA)
