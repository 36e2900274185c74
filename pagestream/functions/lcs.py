"""Length of the longest common subsequence of two word lists, bit-parallel."""

from __future__ import annotations

import difflib
from collections import Counter
from collections.abc import Sequence

import pandas as pd
from pyspark.sql.functions import pandas_udf
from pyspark.sql.types import LongType


def lcs_len(a: Sequence[str] | None, b: Sequence[str] | None) -> int:
    """One machine operation handles a word of bits, so n * m / 64 of them; equal ends are cut off first.

    Tokens that the other list lacks are left out before. A list that is a subsequence of the other, as a text within its page, is found in one pass.
    """
    a, b = a if a is not None else (), b if b is not None else ()
    both = set(a).intersection(b)
    a, b = [x for x in a if x in both], [x for x in b if x in both]
    common = 0
    while a and b and a[-1] == b[-1]:
        a.pop()
        b.pop()
        common += 1
    start = 0
    while start < min(len(a), len(b)) and a[start] == b[start]:
        start += 1
    a, b = a[start:], b[start:]
    common += start
    if len(a) > len(b):
        a, b = b, a
    if not a:
        return common
    rest = iter(b)
    if all(token in rest for token in a):
        return common + len(a)
    places: dict[str, int] = {}
    for i, token in enumerate(a):
        places[token] = places.get(token, 0) | 1 << i
    full = (1 << len(a)) - 1
    row = full
    for token in b:
        hit = row & places.get(token, 0)
        if hit:
            row = ((row + hit) | (row - hit)) & full
    return common + len(a) - row.bit_count()


def matching_len(a: Sequence[str] | None, b: Sequence[str] | None) -> int:
    """Total length of the matching blocks of the standard library's differ; never above `lcs_len`."""
    matcher = difflib.SequenceMatcher(None, list(a if a is not None else ()), list(b if b is not None else ()), autojunk=False)
    return sum(m.size for m in matcher.get_matching_blocks())


@pandas_udf(LongType())
def lcs(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([lcs_len(x, y) for x, y in zip(a, b, strict=True)], dtype="int64")


@pandas_udf(LongType())
def matching(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([matching_len(x, y) for x, y in zip(a, b, strict=True)], dtype="int64")


def bag_len(a: Sequence[str], b: Sequence[str]) -> int:
    return (Counter(a) & Counter(b)).total()


@pandas_udf(LongType())
def common_bag(a: pd.Series, b: pd.Series) -> pd.Series:
    """Size of the common bag of words."""
    return pd.Series([bag_len(x, y) for x, y in zip(a, b, strict=True)], dtype="int64")


def page_counts(gold: str | None, outputs: list[tuple[list[str | None], list[int | None] | None, int]], bags: bool = False) -> list[int]:
    """Words of the gold text, then for every output of a page its words and those in common with the gold text.

    An output group is the texts of blocks, a set of bits for each (none: all bits), and the number of bits: bit k tells
    whether output k keeps the block. A block is cut into words once, and equal outputs are compared once.
    """
    want = (gold or "").encode().split()  # the white space of bytes is that of `html.words`
    counts, known = [len(want)], {}
    for texts, bits, n in outputs:
        words = [(t or "").encode().split() for t in texts]
        bits = [(1 << n) - 1] * len(words) if bits is None else bits
        for k in range(n):
            out = tuple(w for ws, b in zip(words, bits, strict=True) if b and b >> k & 1 for w in ws)
            if out not in known:
                known[out] = (bag_len if bags else lcs_len)(want, out)
            counts += [len(out), known[out]]
    return counts
