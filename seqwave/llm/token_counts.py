"""Token counts: batch encoding inside Arrow functions that return lengths only.

``count_tokens(docs, tokenizer_file)`` returns one row per row of ``docs``:
``doc_id, n_bytes, n_tokens, over_limit``.  Defined cases: a null text counts as empty (0 bytes,
0 tokens); a null ``doc_id`` is carried along; repeated rows give repeated results; an empty table
gives an empty result; other columns of ``docs`` are ignored, whatever their names.

Long texts are split only at *safe* boundaries: a byte-level pre-tokenizer always starts a new
pre-token at a single space that stands between two characters that are not white space, so the
counts of the pieces add up exactly.  Equal pieces of a batch are encoded once.
"""

from __future__ import annotations

import os
import re
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from seqwave.llm.common import slices, texts_of

#: White space by the widest of the usual definitions (RE2 class body).
SPACE = r"\x09-\x0d\x1c-\x20\x{85}\x{a0}\x{1680}\x{2000}-\x{200a}\x{2028}\x{2029}\x{202f}\x{205f}\x{3000}"
#: Texts in which some single space is not a safe boundary.
UNSAFE = f"^[{SPACE}]|[{SPACE}]$|[{SPACE}][{SPACE}]"
SAFE_CUT = re.compile(r"(?<=\S)(?= \S)")
SCHEMA = "doc_id long, n_bytes long, n_tokens long, over_limit boolean"


def load_tokenizer(path: str):
    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(path)
    tok.no_truncation()
    tok.no_padding()
    return tok


def by_bytes(items: list[str], most: int = 1 << 20) -> Iterator[list[str]]:
    """Consecutive items in batches of at most ``most`` bytes of UTF-8 (one item at least)."""
    batch, size = [], 0
    for x in items:
        n = len(x) if x.isascii() else len(x.encode("utf-8", "surrogatepass"))
        if batch and size + n > most:
            yield batch
            batch, size = [], 0
        batch.append(x)
        size += n
    if batch:
        yield batch


def lengths(tok, items: list[str]) -> np.ndarray:
    out: list[int] = []
    for batch in by_bytes(items):
        out += map(len, tok.encode_batch_fast(batch, add_special_tokens=False))
    return np.array(out, dtype=np.int64)


def _coded_lengths(tok, pieces: pa.Array, before: str) -> np.ndarray:
    coded = pieces.dictionary_encode()
    each = lengths(tok, [before + x for x in coded.dictionary.to_pylist()])
    return each[coded.indices.to_numpy(zero_copy_only=False)] if len(each) else np.zeros(0, np.int64)


def token_lengths(tok, texts: pa.Array) -> np.ndarray:
    """Number of tokens of each text."""
    total = np.zeros(len(texts), dtype=np.int64)
    unsafe = pc.match_substring_regex(texts, UNSAFE).to_numpy(zero_copy_only=False).astype(bool)
    plain = np.flatnonzero(~unsafe)
    if len(plain):
        lists = pc.split_pattern(texts.take(pa.array(plain)), " ")
        offsets = lists.offsets.to_numpy(zero_copy_only=False).astype(np.int64)
        flat = lists.values.slice(offsets[0], offsets[-1] - offsets[0])
        offsets = offsets - offsets[0]
        count = np.zeros(len(flat), dtype=np.int64)
        head = np.zeros(len(flat), dtype=bool)
        head[offsets[:-1]] = True
        count[head] = _coded_lengths(tok, flat.filter(pa.array(head)), "")
        count[~head] = _coded_lengths(tok, flat.filter(pa.array(~head)), " ")
        sums = np.concatenate([[0], np.cumsum(count)])
        total[plain] = sums[offsets[1:]] - sums[offsets[:-1]]
    odd = np.flatnonzero(unsafe)
    if len(odd):
        cut = [SAFE_CUT.split(x) for x in texts.take(pa.array(odd)).to_pylist()]
        known = list({p for pieces in cut for p in pieces})
        size = dict(zip(known, lengths(tok, known).tolist(), strict=True))
        total[odd] = [sum(map(size.__getitem__, pieces)) for pieces in cut]
    return total


def counter(path: str, limit: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tok = load_tokenizer(path)
        for whole in batches:
            for part in slices(whole, most=16 << 20):
                texts = texts_of(part)
                n = token_lengths(tok, texts)
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id").cast(pa.int64()), pc.binary_length(texts).cast(pa.int64()), pa.array(n), pa.array(n > limit)],
                    names=["doc_id", "n_bytes", "n_tokens", "over_limit"],
                )

    return run


def count_tokens(docs: DataFrame, tokenizer_file: str, limit: int = 1024) -> DataFrame:
    return docs.select("doc_id", "text").mapInArrow(counter(tokenizer_file, limit), SCHEMA)
