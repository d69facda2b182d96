"""Plain restatements of similarity, used by several tests."""

import collections
import re

WORD = re.compile(r"[^ \t\n\r\x0b\f]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def shingles(text, k=5):
    w = WORD.findall((text or "").translate(LOWER))
    return {tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))} if w else set()


def jaccard(a, b):
    return len(a & b) / len(a | b) if a | b else 1.0


def removed_by_force(values, threshold=0.8, least=1):
    """Line numbers that go, by place of the text: lines whose word set is similar to that of any earlier line."""
    seen, out, have = [], collections.defaultdict(list), set()
    for i, t in enumerate(values):
        for j, line in enumerate((t or "").split("\n")):
            w = frozenset(WORD.findall(line))
            if len(w) < least:
                continue
            if w in have or any(4 * max(len(w), len(x)) <= 5 * min(len(w), len(x)) and len(w & x) * 5 >= 4 * len(w | x) for x in seen):
                out[i].append(j)
            if w not in have:
                have.add(w)
                seen.append(w)
    return out
