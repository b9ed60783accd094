"""Plain Python versions of the operators' contracts, for small tables."""

from __future__ import annotations

import hashlib
import re
from collections import Counter

SPACED = re.compile(r"[^\x20\x09-\x0D]+")
ALNUM = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def lower(text: str | None) -> str:
    return re.sub("[A-Z]", lambda m: chr(ord(m[0]) + 32), text or "")


def shingles(text: str | None) -> set[tuple[str, ...]]:
    w = SPACED.findall(lower(text))
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} or ({tuple(w)} if w else set())


def near_duplicates(rows: list[tuple[int, str | None]], percent: int = 85) -> set[tuple[int, int, int, bool]]:
    sets = {d: shingles(t) for d, t in rows}
    root = {d: d for d in sets}

    def find(x: int) -> int:
        while root[x] != x:
            x = root[x]
        return x

    by: dict[tuple[str, ...], list[int]] = {}
    for d, s in sets.items():
        for x in s:
            by.setdefault(x, []).append(d)
    both: Counter[tuple[int, int]] = Counter()
    for ds in by.values():
        ds = sorted(ds)
        both.update((a, b) for i, a in enumerate(ds) for b in ds[i + 1 :])
    for (a, b), n in both.items():
        if 100 * n >= percent * (len(sets[a]) + len(sets[b]) - n):
            x, y = sorted((find(a), find(b)))
            root[y] = x
    return {(d, len(s), find(d), find(d) == d) for d, s in sets.items()}


def quality(text: str | None) -> tuple[int, int, int, int, int, bool]:
    text = text or ""
    w = SPACED.findall(text)
    three = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
    count = Counter(three)
    hit = {i + j for i, t in enumerate(three) if count[t] > 1 for j in range(3)}
    lines = [x for x in text.split("\n") if SPACED.search(x)]
    n = len(w)
    return n, sum(map(len, w)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(hit), n < 50 or 100 * len(hit) > 50 * n


def contamination(rows: list[tuple[int, str | None]], bench: list[tuple[int, str | None]]) -> set[tuple]:
    windows: dict[tuple[str, ...], set[int]] = {}
    for item, text in bench:
        w = ALNUM.findall(lower(text))
        n = min(13, len(w))
        for i in range(len(w) - n + 1 if w else 0):
            windows.setdefault(tuple(w[i : i + n]), set()).add(item)
    sizes = {len(w) for w in windows}
    out = set()
    for d, text in rows:
        w = ALNUM.findall(lower(text))
        hit, items = set(), set()
        for n in sizes:
            for i in range(len(w) - n + 1):
                if (x := tuple(w[i : i + n])) in windows:
                    hit.update(range(i, i + n))
                    items |= windows[x]
        digest = hashlib.sha256(",".join(sorted(map(str, items))).encode()).hexdigest()
        out.add((d, len(w), len(hit), len(items), digest, bool(hit) and 20 * len(hit) >= len(w)))
    return out


def base_scores(rows: list[tuple[int, str | None]]) -> dict[int, tuple]:
    """doc_id to (held_out, n_tokens, n_known, train_tokens, base_score)."""
    import math
    import zlib

    texts = {d: [*SPACED.findall(lower(t)), None] for d, t in rows}
    out = {d: zlib.crc32(str(d).encode()) % 5 == 1 for d in texts}
    count: Counter = Counter()
    for d, w in texts.items():
        if not out[d]:
            count.update(w)
    n, v = sum(count.values()), len(count)
    score = {d: sum(math.log10((count[x] + 0.5) / (n + 0.5 * (v + 1))) for x in w) for d, w in texts.items()}
    return {d: (out[d], len(w), sum(count[x] > 0 for x in w), n, score[d]) for d, w in texts.items()}


def lm_scores(rows: list[tuple[int, str | None]], weights: tuple[float, float]) -> dict[int, float]:
    """The log10 probability of each text under exact counts, quantised as levels are, of words, pairs and triples."""
    import math
    import zlib

    def quantised(c: int) -> float:
        return 2.0 ** (c.bit_length() - 1) * 1.36 if c > 1 else float(c)

    def smoothed(count: float, context: float, shorter: float, weight: float) -> float:
        own = weight * context**0.75
        return (min(count, context) + own * shorter) / (context + own) if context else shorter

    texts = {d: [*SPACED.findall(lower(t)), None] for d, t in rows}
    count: Counter = Counter()
    for d, w in texts.items():
        if zlib.crc32(str(d).encode()) % 5 != 1:
            padded = [None, None, *w]
            for i in range(2, len(padded)):
                count.update([(padded[i],), tuple(padded[i - 1 : i + 1]), tuple(padded[i - 2 : i + 1])])
    n, v = sum(c for g, c in count.items() if len(g) == 1), sum(len(g) == 1 for g in count)
    out = {}
    for d, w in texts.items():
        total, padded = 0.0, [None, None, *w]
        for i in range(2, len(padded)):
            x, h, g = padded[i], padded[i - 1], padded[i - 2]
            prior = (count[(x,)] + 0.5) / (n + 0.5 * (v + 1))
            two = smoothed(quantised(count[(h, x)]), quantised(count[(h,)]), prior, weights[0])
            total += math.log10(smoothed(quantised(count[(g, h, x)]), quantised(count[(g, h)]) if i > 2 else 0.0, two, weights[1]))
        out[d] = total
    return out


def token_ids(texts: list[str | None], end: int) -> list[list[int]]:
    from nearpattern import _tokenizer_assets
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    return [[*t.encode(x or "", add_special_tokens=False).ids, end] for x in texts]


def check_packing(rows: list[tuple[int, str | None]], pieces: list[tuple], size: int = 1024) -> int:
    """Asserts that the pieces hold every id once and that sequences are gapless; returns the padding."""
    import struct
    import zlib

    ids = dict(zip((d for d, _ in rows), token_ids([t for _, t in rows], 0)))
    by_doc: dict[int, list[tuple]] = {}
    by_sequence: dict[int, list[tuple[int, int]]] = {}
    for d, start, length, crc, n, sequence, offset in pieces:
        assert n == len(ids[d]) and length > 0
        part = ids[d][start : start + length]
        assert crc == zlib.crc32(struct.pack(f"<{len(part)}I", *part)) and len(part) == length
        by_doc.setdefault(d, []).append((start, length))
        by_sequence.setdefault(sequence, []).append((offset, length))
    assert by_doc.keys() == ids.keys()
    for d, own in by_doc.items():
        at = 0
        for start, length in sorted(own):
            assert start == at
            at += length
        assert at == len(ids[d])
    padding = 0
    for own in by_sequence.values():
        at = 0
        for offset, length in sorted(own):
            assert offset == at
            at += length
        assert at <= size
        padding += 0 if at & (at - 1) == 0 else size - at
    return padding


def line_dedup(rows: list[tuple[int, str | None]], every: int = 3) -> dict[int, tuple]:
    """doc_id to (text, lines, removed lines), chunk by chunk."""
    first: dict[str, tuple[int, int]] = {}
    chunks: dict[int, list[list[str]]] = {}
    for d, text in sorted(rows):
        own: list[list[str]] = [[]]
        before = 0
        lines = (text or "").split("\n")
        for k, line in enumerate(lines):
            h = int(hashlib.md5(line.encode()).hexdigest()[:5], 16)
            own[-1].append(line)
            if (before * 31 + h) % (1 << 20) % every == 0 or len(line) >= 300 or (k + 1 < len(lines) and len(lines[k + 1]) >= 300):
                own.append([])
            before = h
        chunks[d] = [c for c in own if c]
        for k, c in enumerate(chunks[d]):
            first.setdefault("\n".join(c), (d, k))
    out = {}
    for d, text in rows:
        keep, gone = [], 0
        for k, c in enumerate(chunks[d]):
            body = "\n".join(c)
            if first[body] != (d, k) and (len(c) > 1 or len(body) >= 300 or len(SPACED.findall(body)) > 50):
                gone += len(c)
            else:
                keep.append(body)
        out[d] = (None if text is None else "\n".join(keep), 0 if text is None else text.count("\n") + 1, gone)
    return out
