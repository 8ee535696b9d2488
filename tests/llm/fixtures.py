"""Small tables with nulls, empty and long texts, ties, repeated rows and clashing extra columns."""

from __future__ import annotations

import random
import re

SCHEMA = "doc_id long, text string, source string, uid string, score string, bucket string, rank string"
WORDS = ["alpha", "beta", "Gamma", "delta", "épsilon", "zeta", "eta", "theta", "iota", "kappa", "lambda", "mu", "nu", "xi", "omicron", "pi", "rho"]


def prose(rng: random.Random, n: int) -> str:
    return " ".join(rng.choice(WORDS) + str(rng.randrange(30)) for _ in range(n))


def documents(seed: int = 5) -> list[tuple]:
    rng = random.Random(seed)
    texts = [prose(rng, rng.randrange(1, 120)) for _ in range(40)]
    texts += texts[:8]  # exact copies
    for t in texts[8:20]:  # near copies: a word changed
        w = t.split(" ")
        w[rng.randrange(len(w))] = "changed"
        texts.append(" ".join(w))
    passage = prose(rng, 60)
    texts += [prose(rng, 20) + " " + passage + " " + prose(rng, 20) for _ in range(6)]
    texts += ["", None, " ", "\n\t", "one", "one", "ONE", "two words", "a" * 700, "ab" * 400, "x <|endoftext|> y", "line\nline\nReleased under the MIT License.\nend", prose(rng, 4000)]
    rows = [(i, t, rng.choice(["s1", "s2", "s3", None]), "u", "0", "b", "r") for i, t in enumerate(texts)]
    rows += [rows[3], rows[3], (None, texts[4], "s1", "u", "0", "b", "r"), (None, "only here with no id", None, "u", "0", "b", "r")]
    return rows


def frame(spark, rows=None, partitions: int = 3):
    rows = documents() if rows is None else rows
    return spark.createDataFrame(spark.sparkContext.parallelize(rows, partitions), SCHEMA) if rows else spark.createDataFrame([], SCHEMA)


def split_words(text: str | None) -> list[str]:
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")
