"""Packing: cost-balanced packing of token ids into sequences of a fixed length.

The cost of a piece of ``n`` tokens is ``LINEAR * n + QUADRATIC * n * n`` (projection and attention
work).  A document is its token ids and one closing id.  Pieces of a full sequence are cut off
first; the rests of a block of documents are assigned in descending length to the open sequence of
lowest cost with room left, and cut only if no open sequence has room for the whole rest.  The open
sequences of a block hold exactly its tokens: full ones, and powers of two for what is left, which
need no padding.

Blocks hold a bounded number of tokens and are packed where the documents are read, so nothing is
shuffled; the sequence number is (task partition, running number), the same again if a task is
rerun.  Defined cases: a null text is empty (its closing id alone is packed); null ``doc_id`` and
repeated rows are packed like others, row by row; an empty table gives an empty result; columns
other than ``doc_id`` and ``text`` are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame

from seqwave.llm.common import gathered, slices, split_words, texts_of, word_codes
from seqwave.llm.token_counts import by_bytes, load_tokenizer

SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
LINEAR, QUADRATIC = 1.0, 1.0 / 1024


def cost(n):
    return LINEAR * n + QUADRATIC * n * n


#: Words of letters with ASCII punctuation behind: one pre-token, or two.
SIMPLE, TAIL = r"^\pL+[!-/:-@\[-`{-~]*$", r"[!-/:-@\[-`{-~]$"


def closing_ids(tok) -> np.ndarray:
    """For each id, whether its token closes a pre-token."""
    vocabulary = tok.get_vocab()
    out = np.zeros(max(vocabulary.values()) + 1, bool)
    out[[i for t, i in vocabulary.items() if t.endswith("</w>")]] = True
    return out


def word_ids(tok, words: pa.Array, closes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """A pool of ids, and where in it the ids of each word begin and how many they are.

    A call for each word costs more than the encoding itself, so simple words are encoded in lines and
    told apart by the tokens that close their pre-tokens; others go one by one.
    """
    simple = pc.match_substring_regex(words, SIMPLE).to_numpy(zero_copy_only=False).astype(bool)
    parts = 1 + pc.match_substring_regex(words, TAIL).to_numpy(zero_copy_only=False).astype(np.int64)
    plain, rest = np.flatnonzero(simple), np.flatnonzero(~simple)
    lines = [" ".join(part) for part in by_bytes(words.take(pa.array(plain)).to_pylist(), 1 << 13)]
    parts_of_row = [np.zeros(0, np.uint32)]
    for k in range(0, len(lines), 32):  # encodings take far more room than their ids
        parts_of_row += [np.array(e.ids, dtype=np.uint32) for e in tok.encode_batch_fast(lines[k : k + 32], add_special_tokens=False)]
    # a letter that normalises to several pre-tokens ("İ") closes more than its word's parts: such lines' words go one by one
    held = np.cumsum([0] + [line.count(" ") + 1 for line in lines])
    due = np.diff(np.concatenate([[0], np.cumsum(parts[plain])])[held])
    fits = np.array([int(closes[x].sum()) == n for x, n in zip(parts_of_row[1:], due.tolist(), strict=True)], dtype=bool)
    rest = np.concatenate([rest, plain[~np.repeat(fits, np.diff(held))]])
    plain = plain[np.repeat(fits, np.diff(held))]
    row = np.concatenate([parts_of_row[0], *(x for x, ok in zip(parts_of_row[1:], fits, strict=True) if ok)])
    ends = np.flatnonzero(closes[row])
    begin, size = np.zeros(len(words), np.int64), np.zeros(len(words), np.int64)
    last = ends[np.cumsum(parts[plain]) - 1] + 1 if len(plain) else ends
    begin[plain] = np.concatenate([[0], last[:-1]]) if len(plain) else 0
    size[plain] = last - begin[plain]
    own = [e.ids for part in by_bytes(words.take(pa.array(rest)).to_pylist()) for e in tok.encode_batch_fast(part, add_special_tokens=False)]
    size[rest] = [len(x) for x in own]
    begin[rest] = len(row) + np.cumsum(size[rest]) - size[rest]
    return np.concatenate([row, np.array([i for x in own for i in x], dtype=np.uint32)]), begin, size


def token_ids(tok, texts: pa.Array, end_id: int, closes: np.ndarray, step: int = 1 << 19) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Ids and lengths of runs of texts, each text closed by ``end_id``.

    Only for tokenizers that drop white space: words are encoded once for all texts given, and put
    together for about ``step`` words at a time.
    """
    flat, offsets = split_words(texts)
    words, code = word_codes(flat)
    del flat
    pool, begin, size = word_ids(tok, words, closes)
    lo = 0
    while lo < len(texts):
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + step, side="right")) - 1)
        own = code[offsets[lo] : offsets[hi]]
        n = size[own]
        ends = np.concatenate([[0], np.cumsum(n)])
        total = ends[offsets[lo : hi + 1] - offsets[lo]]
        ids = pool[np.repeat(begin[own] - ends[:-1], n) + np.arange(ends[-1])]
        yield np.insert(ids, total[1:], np.uint32(end_id)), np.diff(total) + 1
        lo = hi


def capacities(tokens: int, width: int) -> list[int]:
    """Sequence lengths that hold exactly ``tokens``: full ones, then falling powers of two."""
    rest = tokens % width
    return [width] * (tokens // width) + [1 << b for b in range(rest.bit_length() - 1, -1, -1) if rest >> b & 1]


def assign(lengths: np.ndarray, width: int) -> list[tuple[int, int, int, int, int]]:
    """(document, start, length, sequence, offset) for every piece of a block of documents."""
    out, seq = [], 0
    for d in np.flatnonzero(lengths >= width):
        for k in range(int(lengths[d]) // width):
            out.append((int(d), k * width, width, seq, 0))
            seq += 1
    rest = lengths % width
    room = np.array(capacities(int(rest.sum()), width), dtype=np.int64)
    used = np.zeros(len(room), dtype=np.int64)
    load = np.zeros(len(room))
    for d in np.argsort(-rest, kind="stable"):
        n, start = int(rest[d]), int(lengths[d] - rest[d])
        while n:
            fits = np.where(room - used >= n, load, np.inf)
            s = int(np.argmin(fits))
            if not np.isfinite(fits[s]):
                s = int(np.argmax(room - used))
            take = min(n, int(room[s] - used[s]))
            out.append((int(d), start, take, seq + s, int(used[s])))
            used[s] += take
            load[s] += cost(take)
            n, start = n - take, start + take
    return out


def packer(path: str, width: int, end_id: int, block_tokens: int, batch_bytes: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tok = load_tokenizer(path)
        closes = closing_ids(tok)
        context = TaskContext.get()
        first = (context.partitionId() if context else 0) << 36
        keys: list[pa.Array] = []
        parts: list[np.ndarray] = []
        sizes: list[np.ndarray] = []

        def packed() -> pa.RecordBatch:
            nonlocal first
            doc_id, ids, n = pa.concat_arrays(keys), np.concatenate(parts).astype("<u4"), np.concatenate(sizes)
            begin = np.concatenate([[0], np.cumsum(n)])
            rows = np.array(assign(n, width), dtype=np.int64).reshape(-1, 5)
            d, start, length, seq, offset = rows.T
            lo = begin[d] + start
            crc = np.fromiter((zlib.crc32(ids[a : a + k]) for a, k in zip(lo.tolist(), length.tolist(), strict=True)), np.int64, len(lo))
            out = [doc_id.take(pa.array(d)), *map(pa.array, (start, length, crc, n[d], first + seq, offset))]
            first += int(seq.max()) + 1
            keys.clear(), parts.clear(), sizes.clear()
            return pa.RecordBatch.from_arrays(out, names=["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"])

        held = 0
        for whole in gathered(batches, batch_bytes):
            for part in slices(whole, most=batch_bytes):
                doc_id, at = part.column("doc_id").cast(pa.int64()), 0
                for ids, n in token_ids(tok, texts_of(part), end_id, closes):
                    keys.append(doc_id.slice(at, len(n)))
                    parts.append(ids)
                    sizes.append(n)
                    at += len(n)
                    held += len(ids)
                    if held >= block_tokens:
                        yield packed()
                        held = 0
        if held:
            yield packed()

    return run


def pack(docs: DataFrame, tokenizer_file: str, width: int = 2048, end_id: int = 1, block_tokens: int = 1 << 20, batch_bytes: int = 20 << 20) -> DataFrame:
    """One row per piece; sequences are padded to ``width`` unless their length is a power of two.

    ``batch_bytes`` of text are tokenized at a time: more finds more equal words, and takes more memory.
    """
    return docs.select("doc_id", "text").mapInArrow(packer(tokenizer_file, width, end_id, block_tokens, batch_bytes), SCHEMA)
