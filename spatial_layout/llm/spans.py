"""Spans of kinds in texts, and the columns that queries derive from them."""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import pyarrow as pa

from .common import sliced

Span = tuple[str, int, int]


def in_order(spans: list[Span], kinds: tuple[str, ...]) -> list[Span]:
    """By start, then by the order in which the kinds are listed, then by end."""
    return sorted(set(spans), key=lambda s: (s[1], kinds.index(s[0]), s[2]))


def joined(spans: list[Span], kinds: tuple[str, ...]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in in_order(spans, kinds))


def digest_columns(base: list[Span], more: list[Span], kinds: tuple[str, ...]) -> tuple:
    """Counts of base spans by kind, SHA-256 of them, all spans."""
    text = joined(base, kinds)
    return (*(sum(s[0] == k for s in base) for k in kinds), hashlib.sha256(text.encode()).hexdigest(), joined([*base, *more], kinds))


def digested(find: Callable[[str], tuple[list[Span], list[Span]]], kinds: tuple[str, ...], batches) -> Iterator:
    """Batches (doc_id, text) -> doc_id, n_<kind>..., base_sha256, spans."""
    names = ["doc_id", *(f"n_{k}" for k in kinds), "base_sha256", "spans"]
    types = [pa.int64()] * (1 + len(kinds)) + [pa.string(), pa.string()]
    for batch in sliced(batches):
        out = [(doc, *digest_columns(*find(text or ""), kinds)) for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)]
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(list(zip(*out, strict=True)) or [()] * len(names), types, strict=True)], names)


def digest_schema(kinds: tuple[str, ...]) -> str:
    return "doc_id long, " + ", ".join(f"n_{k} long" for k in kinds) + ", base_sha256 string, spans string"
