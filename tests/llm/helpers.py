"""Small document tables with the awkward cases that every operator has to take."""

from __future__ import annotations

import random
import re

from pyspark.sql import DataFrame, SparkSession

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size long, key string, label long, start long, copies string"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def frame(spark: SparkSession, texts: list[tuple[int | None, str | None]], source=lambda i: f"s{i % 3}") -> DataFrame:
    """Rows with further columns whose names clash with those that operators use."""
    return spark.createDataFrame([(i, t, "en", source(i or 0), len(t or ""), 7, "k", 1, 2, "c") for i, t in texts], SCHEMA)


def empty(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([], SCHEMA)


def words_of(text: str | None, lower: bool = False) -> list[str]:
    text = text or ""
    return WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), text) if lower else text)


def sample_texts(seed: int = 3, n: int = 40) -> list[tuple[int | None, str | None]]:
    """Random prose with copies, near copies, shared passages, nulls, empty and long texts, and repeated rows."""
    rng = random.Random(seed)
    vocab = ["".join(rng.choice("abcdefghij") for _ in range(rng.randint(1, 7))) for _ in range(300)] + ["é", "ñandú", "the", "of", "the", "of"]
    line = lambda k: " ".join(rng.choice(vocab) for _ in range(k))
    passage = line(60)
    out: list[tuple[int | None, str | None]] = [(None, "a b c"), (900, None), (901, ""), (902, "  \n\t "), (903, "One"), (904, "one two"), (905, line(3000)), (906, "ab " * 400)]
    for i in range(n):
        text = "\n".join(line(rng.randint(1, 40)) for _ in range(rng.randint(1, 6)))
        out.append((i, text))
        if i % 5 == 0:
            out.append((100 + i, text))
        if i % 4 == 0:
            w = text.split(" ")
            w[len(w) // 2] = "changed"
            out.append((200 + i, " ".join(w)))
        if i % 7 == 0:
            out.append((300 + i, text + "\n" + passage))
    return [*out, out[10], out[10]]
