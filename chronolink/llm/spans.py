"""Spans in a text: their order, their written form and its digest."""

from __future__ import annotations

import hashlib

Span = tuple[str, int, int]  # kind, start, end (code points, end exclusive)


def written(spans: list[Span], kinds: tuple[str, ...], by_kind: bool) -> str:
    """kind:start:end, comma-joined, by kind as listed and then start, or by start and then kind; repeats once."""
    rank = {k: i for i, k in enumerate(kinds)}
    key = (lambda s: (rank[s[0]], s[1], s[2])) if by_kind else (lambda s: (s[1], rank[s[0]], s[2]))
    return ",".join(f"{k}:{a}:{b}" for k, a, b in sorted(set(spans), key=key))


def digest(text: str) -> str:
    return hashlib.sha256(text.encode()).hexdigest()


def merged(spans: list[Span]) -> list[tuple[int, int, str]]:
    """Non-overlapping (start, end, kind of the first) that cover the same."""
    out: list[tuple[int, int, str]] = []
    for k, a, b in sorted(spans, key=lambda s: (s[1], -s[2])):
        if out and a < out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]), out[-1][2])
        else:
            out.append((a, b, k))
    return out
