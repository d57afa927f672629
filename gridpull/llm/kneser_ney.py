"""Interpolated modified Kneser-Ney over the characters of words.

A word is read as its characters between boundary marks; an n-gram is the last n characters of a word's
prefix. A whole text can be read in the same way, as one unit whose n-grams run across its words; it is
then cut into pieces that carry the characters before them, so that no n-gram is lost at a cut.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

#: Boundary marks: before a word (order - 1 times) and after it (fixed values).
BEGIN, END = "\x02", "\x03"
_STEP = 0x9E3779B97F4A7C15
#: Most characters of units that are hashed at once.
RUN_CHARS = 1 << 20


def powers(order: int) -> list[np.uint64]:
    return [np.uint64(pow(_STEP, k, 1 << 64)) for k in range(order)]


class Grams:
    """Hashes of the n-grams of a list of words; every character of a word and its end is one position.

    Words that are ``padded`` have their marks, or the ``order - 1`` characters before them, already.
    """

    def __init__(self, words: list[str], order: int, padded: bool = False):
        words = words if padded else [BEGIN * (order - 1) + w + END for w in words]
        line = "".join(words)
        self.codes = np.frombuffer(line.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64) + np.uint64(1)
        lengths = np.fromiter(map(len, words), np.int64, len(words))
        inside = np.ones(len(self.codes), bool)
        first = np.cumsum(lengths) - lengths
        for j in range(order - 1):
            inside[first + j] = False
        self.at = np.flatnonzero(inside)
        self.word = np.repeat(np.arange(len(words)), lengths - order + 1)
        self.order = order

    def hashes(self, k: int, back: int = 0) -> np.ndarray:
        """Hash of the k characters that end ``back`` before each position."""
        out = np.zeros(len(self.at), np.uint64)
        for j, m in enumerate(powers(k)):
            out += self.codes[self.at - (j + back)] * m
        return out


def runs(units: list[str], order: int, most: int = RUN_CHARS) -> Iterator[tuple[list[str], np.ndarray]]:
    """Padded pieces of units, at most ``most`` positions at once, and the number of the unit of each; empty units have none."""
    pieces, owners, held = [], [], 0
    for i, unit in enumerate(units):
        line = BEGIN * (order - 1) + unit + END if unit else ""
        for start in range(0, len(line) - order + 1, most):
            piece = line[start : start + most + order - 1]
            n = len(piece) - order + 1
            if held + n > most:
                yield pieces, np.array(owners, np.int64)
                pieces, owners, held = [], [], 0
            pieces.append(piece)
            owners.append(i)
            held += n
    if pieces:
        yield pieces, np.array(owners, np.int64)


def hash_strings(grams: list[str]) -> np.ndarray:
    """The same hashes for n-grams given as strings of equal length."""
    if not grams:
        return np.zeros(0, np.uint64)
    k = len(grams[0])
    codes = np.frombuffer("".join(grams).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64).reshape(-1, k) + np.uint64(1)
    return (codes[:, ::-1] * np.array(powers(k), np.uint64)).sum(axis=1, dtype=np.uint64)


def discounts(n1: float, n2: float, n3: float, n4: float) -> tuple[float, float, float]:
    """Discounts of counts 1, 2 and 3 or more from the numbers of n-grams seen once to four times."""
    n1, n2, n3, n4 = (max(float(x), 1.0) for x in (n1, n2, n3, n4))
    y = n1 / (n1 + 2 * n2)
    return tuple(min(max(d, 0.1), most) for d, most in ((1 - 2 * y * n2 / n1, 0.95), (2 - 3 * y * n3 / n2, 1.9), (3 - 4 * y * n4 / n3, 2.9)))


def discount_of(counts: np.ndarray) -> np.ndarray:
    """The discount of each count."""
    d = np.array([0.0, *discounts(*(int((counts == i).sum()) for i in (1, 2, 3, 4)))])
    return d[np.minimum(counts, 3).astype(np.int64)]


def find(keys: np.ndarray, values: np.ndarray, wanted: np.ndarray, default: float) -> np.ndarray:
    """Values of sorted keys; the default where a wanted key is absent."""
    if not len(keys):
        return np.full(len(wanted), default)
    i = np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)
    return np.where(keys[i] == wanted, values[i], default)


def class_model(words: list[str], counts: np.ndarray, order: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Two class-conditional models over one set of shared backoff counts, as their log ratio.

    ``counts`` has a column for class 0 and one for class 1. Orders below the highest are estimated from
    the continuation counts of both classes together; the highest order is class-conditional and backs
    off to them. Returned: sorted n-grams and the log ratio of class 1 to class 0 at each; sorted
    contexts and the log ratio of their backoff weights, which holds wherever the n-gram itself is new.
    """
    g = Grams(words, order)
    top, first, inverse = np.unique(g.hashes(order), return_index=True, return_inverse=True)
    own = np.stack([np.bincount(inverse, counts[g.word, c], len(top)) for c in (0, 1)], 1)
    at = g.at[first]
    g.at = at  # from here on one position for each distinct n-gram

    # shared lower orders: each n-gram counts its distinct left extensions; ``up`` leads from the order above to this one
    levels, lower = {}, np.arange(len(top))
    for k in range(order - 1, 0, -1):
        _, idx, up = np.unique(g.hashes(k)[lower], return_index=True, return_inverse=True)
        lower = lower[idx]
        levels[k] = lower, up, np.bincount(up, minlength=len(idx)).astype(float)
    shared = np.full(len(lower), 1.0 / (len(lower) + 1))
    for k in range(1, order):
        rows, _, seen = levels[k]
        base = shared[levels[k - 1][1]] if k > 1 else shared
        context = g.hashes(k - 1, 1)[rows] if k > 1 else np.zeros(len(rows), np.uint64)
        _, inv = np.unique(context, return_inverse=True)
        d = discount_of(seen)
        total, left = np.bincount(inv, seen), np.bincount(inv, d)
        shared = (seen - d) / total[inv] + left[inv] / total[inv] * base
    shared = shared[levels[order - 1][1]]
    contexts, inv = np.unique(g.hashes(order - 1, 1), return_inverse=True)
    p, weight = [], []
    for c in (0, 1):
        d = np.where(own[:, c] > 0, discount_of(own[:, c]), 0.0)
        total, left = np.bincount(inv, own[:, c]), np.bincount(inv, d)
        backoff = np.where(total > 0, left / np.maximum(total, 1e-9), 1.0)
        p.append(np.where(total[inv] > 0, (own[:, c] - d) / np.maximum(total[inv], 1e-9), 0.0) + backoff[inv] * shared)
        weight.append(backoff)
    tiny = 1e-12
    return top, np.log((p[1] + tiny) / (p[0] + tiny)), contexts, np.log((weight[1] + tiny) / (weight[0] + tiny))


def word_ratios(words: list[str], model: tuple, order: int) -> np.ndarray:
    """Log-likelihood ratio of each word under the two models of ``class_model``."""
    if not words:
        return np.zeros(0)
    top, ratio, contexts, weight = model
    g = Grams(words, order)
    new = find(contexts, weight, g.hashes(order - 1, 1), 0.0)
    h = g.hashes(order)
    i = np.minimum(np.searchsorted(top, h), len(top) - 1) if len(top) else np.zeros(len(h), np.int64)
    value = np.where(top[i] == h, ratio[i], new) if len(top) else new
    return np.bincount(g.word, value, len(words))
