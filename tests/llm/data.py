"""Awkward documents for the training-data operators."""

from __future__ import annotations

import random

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, digest string, fp string, key long, size string, score string, node int, text_hash string, `odd.name` string"


def words(seed: int, n: int) -> str:
    r = random.Random(seed)
    return " ".join("".join(r.choice("abcdefgh") for _ in range(r.randint(2, 7))) for _ in range(n))


def rows() -> list[tuple]:
    base = words(1, 300)
    near = " ".join("changed" if k == 150 else w for k, w in enumerate(base.split()))
    texts = [
        (0, base, "en", "a"),
        (1, base, "en", "a"),
        (2, near, "en", "b"),
        (3, "  " + base + " \n", "fr", None),
        (4, None, None, None),
        (5, "", "en", "a"),
        (6, " \t\n\x0b\f\r", "de", "b"),
        (7, "x", None, "b"),
        (None, words(2, 50), "en", "c"),
        (None, None, None, None),
        (8, words(3, 20), "en", "c"),
        (8, words(3, 20), "en", "c"),
        (8, words(4, 20), "en", "c"),
        (-5, "É日本 🎉 </s><|endoftext|> don't  stop", "fr", "é"),
        (9, words(5, 40_000), "de", "a"),
        (10, "12 !! --", "es", ""),
        (11, "a" * 50_000, "en", "a"),
    ]
    return [(d, t, lang, s, None if t is None else len(t), "d", None, 7, "s", None, None, "h", "o") for d, t, lang, s in texts]


def awkward(spark):
    return spark.createDataFrame(rows(), SCHEMA)


def empty(spark):
    return spark.createDataFrame([], SCHEMA)
