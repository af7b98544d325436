"""Byte-level BPE as a bounded-lookahead streaming transducer, and its inverse.

The merge list fixes how far a token's shape can depend on what follows it. A merge of
rank r at the right edge of the text read so far can only be prevented by a merge of a
lower rank that takes a symbol of its right part; that one again by a lower rank, and so
on. Along such a chain ranks fall, so one pass over the list in rank order gives the
longest chain in bytes (sufficient_lookahead). A token that ends that far before the end
of the bytes read is stable and is emitted at once; the rest is carried on. Merges never
cross the end of an emitted token, so starting again behind it changes nothing. Memory
stays at one chunk plus the lookahead, however long a piece is.

Pieces come from the public pattern of the vocabulary, a window of the text at a time. All go
through the transducer; what it gave for short ones is remembered in a bounded table. So beside a
row's text and its ids memory holds one window of pieces and that table. Decoding feeds token bytes to an incremental
byte-to-text state machine, which holds at most three bytes of an unfinished character.

Edge cases: null counts as empty and gives no tokens; the strings of added tokens are
tokens of their own, as in the library with its default settings; ids without a token
are skipped by the decoder; bytes that are no UTF-8 become U+FFFD; equal and very long
rows need no special care; an empty table gives an empty result; other columns are
not read.
"""

from __future__ import annotations

import codecs
import heapq
import json
from array import array
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from .common import picked

#: Fixed value: the pre-tokenizer's pattern, as published with the vocabulary.
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
NEVER = 1 << 60
#: Code points that are cut into pieces at a time, and the longest piece whose tokens are remembered.
WINDOW, KEPT = 1 << 15, 256
DEFAULT_VOCABULARY = "byte_bpe_50k.json"


def default_path() -> str:
    from isospark import _tokenizer_assets

    return _tokenizer_assets.path(DEFAULT_VOCABULARY)


def byte_letters() -> list[str]:
    """The printable letter that stands for each byte in byte-level vocabularies."""
    shown = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    hidden = iter(range(256, 512))
    return [chr(b if b in set(shown) else next(hidden)) for b in range(256)]


class Transducer:
    def __init__(self, path: str, chunk: int = 2048, remembered: int = 300_000):
        spec = json.load(open(path, encoding="utf-8"))
        letters = byte_letters()
        self.byte_of = {c: b for b, c in enumerate(letters)}
        vocab = spec["model"]["vocab"]
        self.single = [vocab[c] for c in letters]
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in spec["model"]["merges"]]
        self.rank = {(vocab[a], vocab[b]): (r, vocab[a + b]) for r, (a, b) in enumerate(merges)}
        self.order, self.made = {p: r for p, (r, _) in self.rank.items()}, [vocab[a + b] for a, b in merges]
        self.bytes_of: dict[int, bytes] = {i: bytes(self.byte_of[c] for c in t) for t, i in vocab.items() if all(c in self.byte_of for c in t)}
        self.added = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.bytes_of |= {i: t.encode() for t, i in self.added.items()}
        self.lookahead = sufficient_lookahead([(vocab[a], vocab[b], vocab[a + b]) for a, b in merges], {i: len(b) for i, b in self.bytes_of.items()})
        self.chunk, self.limit = max(chunk, self.lookahead + 1), remembered
        self.pattern = regex.compile(PATTERN)
        self.split_added = regex.compile("|".join(map(regex.escape, sorted(self.added, key=len, reverse=True)))) if self.added else None
        self.known: dict[str, tuple[int, ...]] = {}
        self.words: list[bytes] = [self.bytes_of.get(i, b"") for i in range(max(self.bytes_of, default=-1) + 1)]

    def merged(self, ids: list[int]) -> list[int]:
        """All merges within these symbols, lowest rank first, the leftmost of equals first."""
        if len(ids) > 48:
            return self.merged_long(ids)
        get, made = self.order.get, self.made
        ranks = [get(p, NEVER) for p in zip(ids, ids[1:])]
        while ranks:
            least = min(ranks)
            if least == NEVER:
                break
            i = ranks.index(least)
            ids[i] = made[least]
            del ids[i + 1], ranks[i]
            if i < len(ranks):
                ranks[i] = get((ids[i], ids[i + 1]), NEVER)
            if i:
                ranks[i - 1] = get((ids[i - 1], ids[i]), NEVER)
        return ids

    def merged_long(self, ids: list[int]) -> list[int]:
        """The same with a heap over a linked list."""
        n, rank = len(ids), self.rank
        ids, left, right = [*ids], [*range(-1, n - 1)], [*range(1, n + 1)]
        heap = [(rank[p][0], i, p) for i, p in enumerate(zip(ids, ids[1:])) if p in rank]
        heapq.heapify(heap)
        while heap:
            _, i, pair = heapq.heappop(heap)
            j = right[i] if ids[i] >= 0 else n
            if j >= n or (ids[i], ids[j]) != pair:
                continue
            ids[i], ids[j], right[i] = rank[pair][1], -1, right[j]
            if right[i] < n:
                left[right[i]] = i
                if (p := (ids[i], ids[right[i]])) in rank:
                    heapq.heappush(heap, (rank[p][0], i, p))
            if left[i] >= 0 and (p := (ids[left[i]], ids[i])) in rank:
                heapq.heappush(heap, (rank[p][0], left[i], p))
        return [x for x in ids if x >= 0]

    def stream(self, data: bytes):
        """Tokens of one piece, each as soon as it is stable."""
        carry, at = [], 0
        while at < len(data) or carry:
            more = data[at : at + self.chunk]
            at += len(more)
            held = b"".join(self.words[i] for i in carry) + more
            ids = self.merged([self.single[b] for b in held])
            if at >= len(data):
                yield from ids
                return
            end, k, safe = 0, 0, len(held) - self.lookahead
            while k < len(ids) and (end := end + len(self.words[ids[k]])) <= safe:
                k += 1
            yield from ids[:k]
            carry = ids[k:]

    def piece(self, text: str) -> tuple[int, ...]:
        """Tokens of a short piece, kept for the next time it comes."""
        got = tuple(self.stream(text.encode("utf-8", "surrogatepass")))
        if len(self.known) >= self.limit:
            self.known.clear()
        self.known[text] = got
        return got

    def pieces(self, text: str, begin: int, end: int, width: int = WINDOW):
        """Lists of pieces, in order. Each piece is decided by what stands up to two pieces behind it, so the last two of a window are read again."""
        wide = width
        while begin < end:
            stop = min(end, begin + wide)
            got = self.pattern.findall(text, begin, stop)
            if stop < end and len(got) < 3:
                wide *= 2  # a piece longer than the window
                continue
            if stop < end:
                del got[-2:]
            yield got
            begin, wide = begin + sum(map(len, got)), width

    def tokens(self, text: str):
        """Lists of stable tokens, in order; none is longer than what a window or a chunk gives."""
        at, known, piece = 0, self.known, self.piece
        marks = [(m.start(), m.end()) for m in self.split_added.finditer(text)] if self.split_added else []
        for start, end in [*marks, (len(text), len(text))]:
            for found in self.pieces(text, at, start):
                out: list[int] = []
                for x in found:
                    if (got := known.get(x)) is not None:
                        out.extend(got)
                    elif len(x) <= KEPT:
                        out.extend(piece(x))
                    else:
                        out.extend(self.stream(x.encode("utf-8", "surrogatepass")))
                yield out
            if end > start:
                yield [self.added[text[start:end]]]
            at = end

    def encode(self, text: str | None) -> list[int]:
        return [i for part in self.tokens(text) for i in part] if text else []

    def decode(self, ids) -> str:
        """Text of the ids; bytes pass an incremental decoder in bounded portions."""
        machine, out, n = codecs.getincrementaldecoder("utf-8")("replace"), [], len(self.words)
        words = self.words
        for at in range(0, len(ids), 65536):
            out.append(machine.decode(b"".join([words[i] for i in ids[at : at + 65536] if 0 <= i < n])))
        return "".join(out) + machine.decode(b"", True)


def sufficient_lookahead(merges: list[tuple[int, int, int]], size: dict[int, int]) -> int:
    """Bytes behind a token beyond which nothing can change it.

    need(r) = bytes of the right part + the longest need of a lower rank whose left part
    is that right part or one of the tokens at the right part's right edge.
    """
    right: dict[int, int] = {}
    best: dict[int, int] = {}
    longest = max(size.values(), default=1)
    for a, b, made in merges:
        need, edge = 0, b
        while edge is not None:
            need = max(need, best.get(edge, 0))
            edge = right.get(edge)
        need += size[b]
        best[a] = max(best.get(a, 0), need)
        right.setdefault(made, b)
        longest = max(longest, need)
    return longest


@lru_cache(maxsize=4)
def transducer(path: str) -> Transducer:
    return Transducer(path)


def bpe_encode(docs: DataFrame, path: str | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, ids array<int> of every row."""
    d = picked(docs, doc_id=id_col, text=text_col)
    where = path or default_path()

    def run(batches):
        t = transducer(where)
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                got = []
                for x in part.column(1):
                    ids = array("i")
                    for more in t.tokens(x.as_py() or ""):
                        ids.fromlist(more)
                    got.append(np.frombuffer(ids, dtype=np.int32))
                ends = np.cumsum([0, *map(len, got)], dtype=np.int64)
                ids = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate(got) if got else np.empty(0, np.int32)))
                yield pa.RecordBatch.from_arrays([part.column(0), ids], names=["doc_id", "ids"])

    return d.mapInArrow(run, f"doc_id {d.schema['doc_id'].dataType.simpleString()}, ids array<int>")


def bpe_decode(tokens: DataFrame, path: str | None = None, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """doc_id, ids, text of every row of token ids (null ids: empty)."""
    d = picked(tokens, doc_id=id_col, ids=ids_col)
    where = path or default_path()

    def run(batches):
        t = transducer(where)
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                ids = part.column(1)
                flat = ids.flatten().to_numpy(zero_copy_only=False)
                ends = np.cumsum([0, *ids.value_lengths().fill_null(0).to_pylist()])
                text = [t.decode(flat[a:b].tolist()) for a, b in zip(ends, ends[1:])]
                yield pa.RecordBatch.from_arrays([part.column(0), ids, pa.array(text, pa.string())], names=["doc_id", "ids", "text"])

    return d.mapInArrow(run, f"doc_id {d.schema['doc_id'].dataType.simpleString()}, ids array<int>, text string")
