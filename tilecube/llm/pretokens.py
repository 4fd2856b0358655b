"""Pre-tokens of a byte-level BPE for many texts at once, found with array operations.

A pre-token is an optional space and a run of letters, numbers or other signs; of a run of white space the
last character is left to what follows, and seven English endings stand alone. The split equals
the tokenizers library's byte-level pre-tokenizer (tests compare them). Which class a character has is asked of that
pre-tokenizer when the character is first seen, so that it doesn't hang on the version of Unicode that Python has.
"""

from __future__ import annotations

import json
import re
from collections.abc import Callable

import numpy as np

LETTER, NUMBER, SPACE, OTHER, UNKNOWN = 0, 1, 2, 3, 4
_classes = np.full(0x110000, UNKNOWN, np.uint8)
#: Odd multipliers for the hashes.
MULTIPLIERS = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)


def read_spec(path: str) -> tuple[dict, dict[str, int]]:
    """A tokenizers .json file and its added tokens; only byte-level BPE as this module splits for is taken."""
    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    model, split = spec["model"], spec.get("pre_tokenizer") or {}
    plain = not any(model.get(k) for k in ("dropout", "unk_token", "continuing_subword_prefix", "end_of_word_suffix", "byte_fallback", "ignore_merges"))
    level = split.get("type") == "ByteLevel" and not split.get("add_prefix_space") and split.get("use_regex", True)
    added = spec.get("added_tokens") or []
    whole = not any(t.get(k) for t in added for k in ("single_word", "lstrip", "rstrip", "normalized"))
    if model.get("type", "BPE") != "BPE" or not plain or not level or not whole or spec.get("normalizer"):
        raise ValueError(f"{path} isn't a plain byte-level BPE: its tokens would be counted wrongly")
    return spec, {t["content"]: t["id"] for t in added}


def added_pattern(added: dict[str, int]) -> re.Pattern | None:
    """Finds added tokens in a text: the leftmost, and of those the longest."""
    return re.compile("|".join(map(re.escape, sorted(added, key=lambda t: (-len(t), t))))) if added else None


def char_classes(cp: np.ndarray) -> np.ndarray:
    """The classes of code points. Of new ones the library is asked: each stands after a letter, after a number and before a sign."""
    got = _classes[cp]
    if (got == UNKNOWN).any():
        from tokenizers import pre_tokenizers

        split = pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=True)
        new = np.unique(cp[got == UNKNOWN])
        for lo in range(0, len(new), 1 << 14):
            some = new[lo : lo + (1 << 14)]
            text = "".join(f"a{c}1{c}!\n" for c in map(chr, some.tolist()))
            edge = np.zeros(6 * len(some), bool)
            edge[[a for _, (a, _) in split.pre_tokenize_str(text)]] = True
            after_letter, after_one, _, before_sign = edge.reshape(-1, 6)[:, 1:5].T
            cut = edge.reshape(-1, 6)[:, 3]
            _classes[some] = np.where(~after_letter, LETTER, np.where(~after_one & ~cut, NUMBER, np.where(before_sign, SPACE, OTHER)))
        _classes[0x20] = SPACE  # a plain space belongs to what follows, so the places above don't tell
        got = _classes[cp]
    return got


def code_points(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """All code points, and where each text starts (one more entry for the end)."""
    ends = np.cumsum([0, *map(len, texts)])
    return np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32), ends


def token_starts(cp: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Positions where pre-tokens start; none goes over the end of a text."""
    n = len(cp)
    if not n:
        return np.zeros(0, np.int64)
    cls = char_classes(cp)
    first = np.zeros(n + 1, bool)
    first[ends] = True
    edge = first.copy()
    edge[1:n] |= cls[1:] != cls[:-1]
    edge[0] = edge[n] = True
    start = edge[:n].copy()
    runs = np.flatnonzero(edge)
    white = np.flatnonzero(cls[runs[:-1]] == SPACE)
    after = runs[white + 1]
    after = after[~first[after]]  # white space at a text's end stays whole
    start[after - 1] = True
    start[after[cp[after - 1] == 0x20]] = False
    quote = np.flatnonzero((cp == 0x27) & start)
    quote = quote[(quote + 1 < n)]
    quote = quote[~first[quote + 1]]
    if len(quote):
        one = cp[quote + 1]
        has_two = (quote + 2 < n) & ~first[np.minimum(quote + 2, n)]
        two = np.where(has_two, cp[np.minimum(quote + 2, n - 1)], 0)
        length = np.where(np.isin(one, [ord(x) for x in "stmd"]), 2, 0)
        for pair in ("re", "ve", "ll"):
            length[(one == ord(pair[0])) & (two == ord(pair[1]))] = 3
        quote, length = quote[length > 0], length[length > 0]
        start[quote + 1] = False
        end = quote + length
        start[end[end < n]] = True
    return np.flatnonzero(start)


_powers: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def powers_of(multiplier: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """At least n powers of an odd number and of its inverse, modulo 2^64; kept for the next call unless they are very many."""
    got = _powers.get(multiplier)
    if got is None or len(got[0]) < n:
        size = max(n, 1 << 16) * 5 // 4
        both = (multiplier | 1, pow(multiplier | 1, -1, 1 << 64))
        got = tuple(np.cumprod(np.full(size, x, np.uint64)) for x in both)
        if size <= 1 << 21:
            _powers[multiplier] = got
    return got


def span_hashes(cp: np.ndarray, starts: np.ndarray, stops: np.ndarray, multiplier: int) -> np.ndarray:
    """A 64-bit polynomial hash of each span, from one running sum over all code points."""
    with np.errstate(over="ignore"):
        powers, down = powers_of(multiplier, len(cp) + 1)
        sums = np.zeros(len(cp) + 1, np.uint64)
        mixed = (cp.astype(np.uint64) + np.uint64(1)) * np.uint64(0xD6E8FEB86659FD93)
        np.cumsum((mixed ^ (mixed >> np.uint64(29))) * powers[: len(cp)], out=sums[1:])
        got = (sums[stops] - sums[starts]) * down[starts]
        got ^= got >> np.uint64(32)
        return got * np.uint64(0x94D049BB133111EB)


def distinct_spans(cp: np.ndarray, starts: np.ndarray, stops: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Indices of one span of each distinct content, and each span's place among these.

    Spans are matched by a 64-bit hash and then compared with the chosen one by length and a second,
    independent hash; if any two differ, spans are told apart by their characters.
    """
    _, some, place = np.unique(span_hashes(cp, starts, stops, MULTIPLIERS[0]), return_index=True, return_inverse=True)
    second = span_hashes(cp, starts, stops, MULTIPLIERS[1])
    size = stops - starts
    if (second != second[some][place]).any() or (size != size[some][place]).any():
        seen: dict[bytes, int] = {}
        place = np.array([seen.setdefault(cp[a:b].tobytes(), len(seen)) for a, b in zip(starts, stops, strict=True)])
        some = np.unique(place, return_index=True)[1]
    return some, place


class TokenCache:
    """Values of pre-tokens seen in this process, about `bound` at most: when the newer half is full the older one, whose
    tokens weren't asked for since, is given up."""

    def __init__(self, make: Callable[[list[str]], list], bound: int = 1 << 20):
        self.make, self.bound, self.known, self.older = make, bound, {}, {}

    def get(self, tokens: list[str]) -> list:
        if len(self.known) > self.bound // 2:
            self.known, self.older = {}, self.known
        known, older = self.known, self.older
        new = [t for t in tokens if t not in known]
        if new and older:
            known.update((t, older[t]) for t in new if t in older)
            new = [t for t in new if t not in older]
        if new:
            known.update(zip(new, self.make(new), strict=True))
        return [known[t] for t in tokens]


def tokens_of(texts: list[str]) -> tuple[list[str], np.ndarray, np.ndarray]:
    """Distinct pre-tokens; for each pre-token its place among them; for each text its number of pre-tokens."""
    cp, ends = code_points(texts)
    starts = token_starts(cp, ends)
    stops = np.append(starts[1:], len(cp)) if len(starts) else starts
    if not len(starts):
        return [], starts, np.zeros(len(texts), np.int64)
    some, place = distinct_spans(cp, starts, stops)
    whole = "".join(texts)
    names = [whole[a:b] for a, b in zip(starts[some].tolist(), stops[some].tolist(), strict=True)]
    bounds = np.searchsorted(starts, ends)
    return names, place, np.diff(bounds)
