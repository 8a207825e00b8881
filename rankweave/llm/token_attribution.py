"""Token counts of fields and sections from one encoding of the whole document.

The document (its fields joined by one newline each) is encoded once. The byte span of every token follows from
the bytes tokens cover, and an interval join inside the row (binary search of spans among section bounds) gives
each token to one section. A token that crosses a boundary goes by the rule: ``first`` to the section of its first
byte, ``last`` to that of its last byte, ``largest`` to that with most of its bytes (earlier one on a tie).

Sections of a text are its lines, each with the newline that ends it; a text that ends in a newline has no empty
last section. Defined cases: null or empty text (or field) is one section from 0 to 0 with no tokens; null ids and
repeated rows give rows like any others; an empty table gives none; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textkernel import Block, blocks, owner, raw_texts, sliced
from .tokens import byte_cache, token_widths

SCHEMA = "doc_id long, section int, start_char long, end_char long, n_tokens long, n_crossing long"
RULES = ("first", "last", "largest")


def default_tokenizer() -> tuple[str, str]:
    from rankweave import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN


def line_sections(block: Block) -> tuple[np.ndarray, np.ndarray]:
    """First byte of every section and the text it belongs to; every text has one at least."""
    after = np.flatnonzero(block.buf == 0x0A) + 1
    own = np.searchsorted(block.start, after - 1, side="right") - 1
    # among texts that start at one place (empty ones), the newline is the last one's
    inner = after < block.end[own]
    start = np.concatenate([block.start, after[inner]])
    text = np.concatenate([np.arange(len(block.start)), own[inner]])
    order = np.lexsort((start, text))
    return start[order], text[order]


def attributed(block: Block, section_start: np.ndarray, section_text: np.ndarray, cache, rule: str) -> tuple[np.ndarray, ...]:
    """Section ends, tokens given to each section, and tokens that cross into or out of each."""
    last = np.append(section_text[1:] != section_text[:-1], True) if len(section_text) else np.empty(0, bool)
    section_end = np.where(last, block.end[section_text], np.append(section_start[1:], 0))
    width = token_widths(block, cache)
    end = np.cumsum(width)
    begin = end - width
    full = np.flatnonzero(section_end > section_start)  # empty sections hold no byte and so no token
    bounds = section_start[full]
    head = np.searchsorted(bounds, begin, side="right") - 1
    tail = np.searchsorted(bounds, end - 1, side="right") - 1
    crossing = head != tail
    if rule == "first":
        got = head
    elif rule == "last":
        got = tail
    else:
        got = head.copy()
        for t in np.flatnonzero(crossing):
            parts = np.arange(head[t], tail[t] + 1)
            held = np.minimum(section_end[full[parts]], end[t]) - np.maximum(bounds[parts], begin[t])
            got[t] = parts[np.argmax(held)]
    counts, crossed = np.zeros(len(section_start), np.int64), np.zeros(len(section_start), np.int64)
    counts[full] = np.bincount(got, minlength=len(full))
    edge = np.zeros(len(full) + 1, np.int64)
    np.add.at(edge, head[crossing], 1)
    np.add.at(edge, tail[crossing] + 1, -1)
    crossed[full] = np.cumsum(edge)[:-1]
    return section_end, counts, crossed


def count_tokens(docs: DataFrame, fields: list[str] | None = None, rule: str = "first", tokenizer: tuple[str, str] | None = None) -> DataFrame:
    """Per document and section (a line of ``text``, or one of several ``fields``): its span and tokens.

    Spans are in characters of the encoded document. With ``fields``, the newline between two fields belongs to
    the earlier one, and sections are numbered in the order of the fields.
    """
    if rule not in RULES:
        raise ValueError(f"rule must be one of {RULES}")
    path, pattern = tokenizer or default_tokenizer()
    names = [f"field_{i}" for i in range(len(fields))] if fields else ["field_0"]

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = byte_cache(path, pattern)
        for batch in sliced(batches):
            ids = batch.column("doc_id").to_numpy(zero_copy_only=False) if not batch.column("doc_id").null_count else np.array(batch.column("doc_id").to_pylist(), object)
            parts = [raw_texts(batch.column(n)) for n in names]
            texts = parts[0] if len(parts) == 1 else [b"\n".join(p) for p in zip(*parts, strict=True)]
            for lo, hi in blocks(texts):
                block = Block(texts[lo:hi], b"")
                if fields:
                    sizes = np.array([[len(p[i]) + (k < len(parts) - 1) for k, p in enumerate(parts)] for i in range(lo, hi)], np.int64)
                    text = owner(np.full(hi - lo, len(parts)))
                    start = (block.start[:, None] + np.cumsum(sizes, axis=1) - sizes).ravel()
                else:
                    start, text = line_sections(block)
                end, counts, crossed = attributed(block, start, text, cache, rule)
                chars = np.zeros(len(block.buf) + 1, np.int64)
                np.cumsum((block.buf & 0xC0) != 0x80, out=chars[1:])
                base = chars[block.start[text]]
                first = np.searchsorted(text, np.arange(hi - lo))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(ids[lo:hi][text], pa.int64()), pa.array((np.arange(len(text)) - first[text]).astype(np.int32)), pa.array(chars[start] - base), pa.array(chars[end] - base), pa.array(counts), pa.array(crossed)],
                    names=["doc_id", "section", "start_char", "end_char", "n_tokens", "n_crossing"],
                )
        cache.clear()  # the worker process goes on to other work

    columns = [F.col(f).cast("string").alias(n) for f, n in zip(fields or ["text"], names, strict=True)]
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), *columns).mapInArrow(count, SCHEMA)
