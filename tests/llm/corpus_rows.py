"""The small odd corpus of the operators' tests."""

from __future__ import annotations

import random

#: Columns that clash with names that operators use inside.
CLASHING = ("mask", "node", "seal", "key", "label", "shard", "c0", "row", "n", "lines", "spans", "measured", "piece", "words")

WORDS = ["the", "of", "and", "river", "stone", "über", "été", "market", "glass", "north", "quiet", "seven", "lamp", "road", "green", "paper", "cloud", "iron", "salt", "wind"]


def prose(rng: random.Random, n: int) -> str:
    return " ".join(rng.choice(WORDS) + str(rng.randint(0, 30)) + rng.choice(["", "", "", ",", ".\n"]) for _ in range(n))


def sample_rows(seed: int = 4) -> list[tuple]:
    """Ids and texts with exact and near copies, shared passages, repeated lines, nulls, empty and odd texts."""
    rng = random.Random(seed)
    texts: list[str | None] = [prose(rng, rng.randint(1, 150)) for _ in range(40)]
    base = prose(rng, 120).split(" ")
    for k in range(12):
        w = list(base)
        for _ in range(k % 5):
            w[rng.randrange(len(w))] = f"new{k}"
        texts.append(" ".join(w))
    passage = prose(rng, 60)
    texts += [f"{prose(rng, 20)}\n{passage}\n{prose(rng, 20)}" for _ in range(4)]
    lines = "\n".join(f"line {i} of a block {i % 3}" for i in range(9))
    texts += [f"{prose(rng, 8)}\n{lines}\n{prose(rng, 8)}" for _ in range(3)]
    texts += [None, "", " \t\n ", "one", "same same same same same same", "a b c d", "A B C D", "日本語 テキスト", "x" * 5000, "it's isn't <|endoftext|> \x1c end", "p##q $5 & <b>", prose(rng, 6000), lines, lines]
    return list(enumerate(texts))
