"""Brute-force forms shared by the tests."""

import re

import xxhash

WORDS = re.compile("[^\x20\x09-\x0d]+")


def bit_print(text: str | None) -> int:
    w = WORDS.findall(re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if not w:
        return 0
    parts = [" ".join(w[i : i + 3]) for i in range(len(w) - 2)] or [" ".join(w)]
    h = [xxhash.xxh64_intdigest(x.encode(), 42) for x in parts]
    return sum((2 * sum(x >> k & 1 for x in h) > len(h)) << k for k in range(64))


def group_roots(prints: list[int], radius: int = 3) -> list[int]:
    up = list(range(len(prints)))

    def find(i: int) -> int:
        while up[i] != i:
            i = up[i]
        return i

    for i in range(len(prints)):
        for j in range(i):
            if (prints[i] ^ prints[j]).bit_count() <= radius:
                a, b = find(i), find(j)
                up[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(prints))]


def shingles(text: str | None, n: int = 5) -> set[str]:
    w = WORDS.findall(re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    return {" ".join(w[i : i + n]) for i in range(len(w) - n + 1)} or {" ".join(w)}
