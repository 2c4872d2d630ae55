"""What the span scans (operators 1 and 6) share: results of a text as kind:start:end lists over code points."""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

from farcell.llm.common import id_and_text
from farcell.llm.token_files import text_chunks

Span = tuple[str, int, int]


def listed(spans: list[Span], order: dict[str, int]) -> str:
    """Spans by start, then by kind as listed, then by end."""
    return ",".join(f"{k}:{a}:{b}" for k, a, b in sorted(spans, key=lambda s: (s[1], order[s[0]], s[2])))


def scan_table(docs: DataFrame, finder: Callable[[], Callable[[list[str]], list[tuple[list[Span], list[Span]]]]], base_kinds: list[str], kinds: list[str], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_<kind> of the base kinds, base_sha256, spans). finder() gives a function from texts to (base, added) spans."""
    order = {k: i for i, k in enumerate(kinds)}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        find = finder()
        for batch in batches:
            ids, texts = batch.column(0), batch.column(1).to_pylist()
            for part in text_chunks(texts):
                found = find(texts[part])
                counts = [pa.array([sum(s[0] == k for s in base) for base, _ in found], pa.int64()) for k in base_kinds]
                sums = [hashlib.sha256(listed(base, order).encode()).hexdigest() for base, _ in found]
                every = [listed(base + more, order) for base, more in found]
                yield pa.RecordBatch.from_arrays([ids[part.start : part.stop], *counts, pa.array(sums), pa.array(every)], names=["doc_id", *(f"n_{k}" for k in base_kinds), "base_sha256", "spans"])

    fields = ", ".join(f"n_{k} long" for k in base_kinds)
    return id_and_text(docs, id_col, text_col).mapInArrow(run, f"doc_id long, {fields}, base_sha256 string, spans string")


def blanked(text: str, spans: list[Span], mark: Callable[[str], str]) -> str:
    """The text with every span replaced by mark(kind); overlapping spans become one, named for the first."""
    if not spans:
        return text
    out, at = [], 0
    merged: list[list] = []
    for kind, a, b in sorted(spans, key=lambda s: (s[1], -s[2])):
        if merged and a < merged[-1][2]:
            merged[-1][2] = max(merged[-1][2], b)
        else:
            merged.append([kind, a, b])
    for kind, a, b in merged:
        out += [text[at:a], mark(kind)]
        at = b
    return "".join(out) + text[at:]
