"""Exact search for the best tag sequence of a sentence: the objective that the passes approximate."""

from __future__ import annotations

from math import log


def exact_sequence(chars: list[str], bi: dict[str, dict[str, int]], smooth: float = 0.5) -> list[int]:
    """Tags of all characters (the first is 1) with the greatest product over gaps of smoothed bigram pattern shares.

    A state is the tags of a gap and of the next one; the gaps before the first and after the last character are 1.
    """
    n = len(chars)
    if n == 1:
        return [1]
    states = {(1, t): (0.0, [1, t]) for t in (0, 1)}
    for g in range(1, n):
        counts = bi.get(chars[g - 1] + chars[g], {})
        total = sum(counts.values()) + 8 * smooth
        after: dict[tuple[int, int], tuple[float, list[int]]] = {}
        for (left, tag), (s, tags) in states.items():
            for right in (0, 1) if g + 1 < n else (1,):
                v = s + log((counts.get(f"n{left}{tag}{right}", 0) + smooth) / total)
                if (tag, right) not in after or v > after[tag, right][0]:
                    after[tag, right] = (v, tags + ([right] if g + 1 < n else []))
        states = after
    return max(states.values())[1]
