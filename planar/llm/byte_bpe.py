"""Byte-level BPE encoding and decoding.

Texts are cut into pieces without a regular expression: code points become classes, classes become transition
functions of a small automaton, and the functions are composed by an associative scan, many texts at a time. The
pieces are byte slices of the batch; each goes through a cache of merged pieces. Offsets of pieces and ids are kept,
so ids decode back to the bytes of each document.
"""

from __future__ import annotations

import base64
import ctypes
import hashlib
import heapq
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

# Classes of code points.
OTHER, LETTER, NUMBER, SPACE = range(4)
# Symbols that the automaton reads: a class, seen with what follows it.
_LETTER, _NUMBER, _OTHER, _QUOTE2, _QUOTE3, _WHITE, _LEAD, _LAST = range(8)
# States: nothing open, inside a run, a leading space taken, one or two letters of a contraction to come.
_NONE, _IN_LETTER, _IN_NUMBER, _IN_OTHER, _IN_WHITE, _LED, _ONE, _TWO = range(8)
#: Bytes of text taken at once and pieces kept in the cache of a worker.
BATCH_BYTES, CACHE = 4_000_000, 600_000
#: Pieces whose offsets are Python numbers at once.
STRETCH = 1 << 16
#: Longer pieces are merged with a heap and not kept.
LONGEST_CACHED = 64


def _automaton() -> tuple[np.ndarray, np.ndarray]:
    """next[symbol, state] and opens[symbol, state]: whether the symbol opens a piece."""
    after = np.zeros((8, 8), np.uint8)
    opens = np.ones((8, 8), bool)
    for symbol, inside in ((_LETTER, _IN_LETTER), (_NUMBER, _IN_NUMBER), (_OTHER, _IN_OTHER)):
        after[symbol] = inside
        opens[symbol, [inside, _LED]] = False
    for symbol, state in ((_QUOTE2, _ONE), (_QUOTE3, _TWO)):
        after[symbol] = state
        after[symbol, [_IN_OTHER, _LED]] = _IN_OTHER
        opens[symbol, [_IN_OTHER, _LED]] = False
    after[_LETTER, _ONE], after[_LETTER, _TWO] = _NONE, _ONE
    opens[_LETTER, [_ONE, _TWO]] = False
    after[_WHITE], after[_LEAD], after[_LAST] = _IN_WHITE, _LED, _NONE
    opens[_WHITE, _IN_WHITE] = False
    return after, opens


@lru_cache(maxsize=1)
def _monoid() -> tuple[np.ndarray, np.ndarray]:
    """All functions that the symbols and a fresh start generate: function[i, state], compose[i, j] (i first, then j).

    Functions 0 to 7 are the symbols, 8 to 15 the same after a fresh start, 16 the identity.
    """
    after, _ = _automaton()
    functions = [tuple(row) for row in after] + [tuple([row[_NONE]] * 8) for row in after] + [tuple(range(8))]
    known = {}
    for i, f in enumerate(functions):
        known.setdefault(f, i)
    at = 0
    while at < len(functions):
        for g in range(17):
            composed = tuple(functions[g][s] for s in functions[at])
            if composed not in known:
                known[composed] = len(functions)
                functions.append(composed)
        at += 1
    n = len(functions)
    table = np.array(functions, np.uint8)
    compose = np.array([[known[tuple(table[j][table[i]])] for j in range(n)] for i in range(n)], np.uint8)
    return table, compose


def _scan(functions: np.ndarray, compose: np.ndarray, width: int = 64) -> np.ndarray:
    """Inclusive prefix composition. Columns of blocks are composed for all blocks at once, the blocks' totals likewise."""
    n, size, flat = len(functions), np.uint16(len(compose)), compose.ravel()
    if n <= width:
        out = functions.copy()
        for i in range(1, n):
            out[i] = compose[out[i - 1], out[i]]
        return out
    blocks = -(-n // width)
    padded = np.full(blocks * width, 16, functions.dtype)
    padded[:n] = functions
    grid = np.ascontiguousarray(padded.reshape(blocks, width).T)
    for i in range(1, width):
        grid[i] = flat.take(grid[i - 1] * size + grid[i])
    before = np.r_[np.array([16], functions.dtype), _scan(grid[-1], compose, width)[:-1]]
    before = before * size
    for i in range(width):
        grid[i] = flat.take(before + grid[i])
    return np.ascontiguousarray(grid.T).ravel()[:n]


@lru_cache(maxsize=1)
def code_point_classes() -> np.ndarray:
    """Class of every code point, as the tokenizer's own pattern engine has them."""
    import tiktoken

    ranks = {bytes([b]): b for b in range(256)}
    every = "".join(map(chr, [*range(0xD800), *range(0xE000, 0x110000)]))
    classes = np.zeros(0x110000, np.uint8)
    for kind, pattern in ((LETTER, r"\p{L}+"), (NUMBER, r"\p{N}+"), (SPACE, r"\s+")):
        engine = tiktoken.Encoding("classes", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        found = engine.decode_bytes(engine.encode_ordinary(every)).decode()
        classes[np.frombuffer(found.encode("utf-32-le"), np.uint32)] = kind
    return classes


def boundaries(text: bytes, starts: np.ndarray, classes: np.ndarray) -> np.ndarray:
    """Byte offsets at which pieces begin. `starts`: ascending byte offsets at which texts begin inside `text`."""
    points = np.frombuffer(text.decode().encode("utf-32-le"), np.uint32)
    n = len(points)
    if not n:
        return np.empty(0, np.int64)
    lengths = (points > 0x7F).astype(np.uint8)
    lengths += points > 0x7FF
    lengths += points > 0xFFFF
    lengths += 1
    offsets = np.cumsum(lengths, dtype=np.int64)
    offsets -= lengths
    firsts = np.unique(np.searchsorted(offsets, starts[starts < len(text)]))
    kind = classes[points]

    def ahead(values: np.ndarray, k: int, none: int) -> np.ndarray:
        out = np.full(n, none, values.dtype)
        out[:-k] = values[k:] if k < n else out[:-k]
        return out

    last = np.zeros(n + 2, bool)
    last[firsts[firsts > 0] - 1] = True
    last[n - 1] = True
    following = ahead(kind, 1, SPACE)
    following[last[:n]] = SPACE  # nothing follows a text, like white space
    symbol = np.array([_OTHER, _LETTER, _NUMBER, _WHITE], np.uint8)[kind]
    symbol[(kind == SPACE) & (following != SPACE)] = _LAST
    symbol[(points == 0x20) & (following != SPACE)] = _LEAD
    quotes = np.flatnonzero(points == 0x27)
    if len(quotes):
        pad = np.r_[points, np.zeros(2, np.uint32)]
        one = np.where(last[quotes], 0, pad[quotes + 1])
        two = np.where(last[quotes] | last[quotes + 1], 0, pad[quotes + 2])
        symbol[quotes[np.isin(one, [ord(c) for c in "stmd"])]] = _QUOTE2
        both = np.isin(one * 65536 + two, [ord(a) * 65536 + ord(b) for a, b in ("re", "ve", "ll")]) & (two < 128)
        symbol[quotes[both]] = _QUOTE3
    table, compose = _monoid()
    functions = symbol.copy()
    functions[firsts] += 8
    state = np.zeros(n, np.uint8)
    state[1:] = table[_scan(functions, compose)[:-1], _NONE]
    state[firsts] = _NONE
    _, opens = _automaton()
    symbol *= 8
    symbol += state
    return offsets[opens.ravel()[symbol]]


class ByteBpe:
    """Ranks of a byte vocabulary with a cache of merged pieces."""

    def __init__(self, path: str, cache: int = CACHE):
        with open(path, "rb") as lines:
            self.ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        self.tokens: list[bytes] = [b""] * (max(self.ranks.values(), default=-1) + 1)
        for token, rank in self.ranks.items():
            self.tokens[rank] = token
        self.forget()
        self.room = len(self.known) + cache
        self.singles = np.array([self.ranks[bytes([b])] for b in range(256)], np.int64)
        #: Above every rank.
        self.none = 1 << 60
        size = len(self.tokens)
        get = self.ranks.get
        pairs = {a * size + b: rank for token, rank in self.ranks.items() for i in range(1, len(token)) if (a := get(token[:i])) is not None and (b := get(token[i:])) is not None}
        self.pair_keys = np.array([*sorted(pairs), self.none], np.int64)
        self.pair_ranks = np.array([*(pairs[k] for k in self.pair_keys[:-1].tolist()), self.none], np.int64)

    def merge(self, piece: bytes) -> list[int]:
        """Ids of a piece: again and again the pair of the lowest rank, the leftmost of equals, is merged."""
        ranks = self.ranks
        n = len(piece)
        ends = list(range(1, n + 1))  # end of the part that starts here
        backs = list(range(-1, n - 1))
        heap = [(rank, i) for i in range(n - 1) if (rank := ranks.get(piece[i : i + 2])) is not None]
        heapq.heapify(heap)
        alive = bytearray(b"\1") * n
        while heap:
            rank, i = heapq.heappop(heap)
            middle = ends[i] if alive[i] else n
            if middle >= n or ranks.get(piece[i : ends[middle]]) != rank:
                continue
            end = ends[i] = ends[middle]
            alive[middle] = 0
            if end < n:
                backs[end] = i
                if (r := ranks.get(piece[i : ends[end]])) is not None:
                    heapq.heappush(heap, (r, i))
            if (j := backs[i]) >= 0 and (r := ranks.get(piece[j:end])) is not None:
                heapq.heappush(heap, (r, j))
        return [ranks[piece[i : ends[i]]] for i in range(n) if alive[i]]

    def merge_many(self, pieces: list[bytes]) -> list[bytes]:
        """Packed ids of short pieces. Pieces of one length are merged side by side: every round each row that still
        has a mergeable pair loses one column, so the rows stay of one length."""
        found: list[bytes] = [b""] * len(pieces)
        lengths = np.array([len(p) for p in pieces])
        for length in np.unique(lengths).tolist():
            rows = np.flatnonzero(lengths == length)
            ids = self.singles[np.frombuffer(b"".join([pieces[i] for i in rows]), np.uint8).reshape(len(rows), length)]
            ranks = self._rank(ids[:, :-1], ids[:, 1:])
            while len(rows):
                width = ids.shape[1]
                at = ranks.argmin(axis=1) if width > 1 else np.zeros(len(rows), np.int64)
                least = ranks[np.arange(len(rows)), at] if width > 1 else np.full(len(rows), self.none)
                if (done := least == self.none).any():
                    for i, row in zip(rows[done].tolist(), ids[done].astype("<u4")):
                        found[i] = row.tobytes()
                    rows, ids, ranks, at, least = (x[~done] for x in (rows, ids, ranks, at, least))
                    if not len(rows):
                        break
                n = np.arange(len(rows))
                ids[n, at] = least
                keep = np.ones(ids.shape, bool)
                keep[n, at + 1] = False
                ids = ids[keep].reshape(len(rows), width - 1)
                keep = np.ones(ranks.shape, bool)
                keep[n, at] = False
                ranks = ranks[keep].reshape(len(rows), width - 2)
                right = np.flatnonzero(at < width - 2)
                ranks[right, at[right]] = self._rank(ids[right, at[right]], ids[right, at[right] + 1])
                left = np.flatnonzero(at > 0)
                ranks[left, at[left] - 1] = self._rank(ids[left, at[left] - 1], ids[left, at[left]])
        return found

    def _rank(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Rank of the token that two neighbours make, or none."""
        keys = left * len(self.tokens) + right
        at = np.searchsorted(self.pair_keys, keys)
        return np.where(self.pair_keys[at] == keys, self.pair_ranks[at], self.none)

    def learn(self, pieces: set[bytes]) -> dict[bytes, bytes]:
        """Packed ids of pieces that the cache lacks; short ones enter it."""
        short = [p for p in pieces if len(p) <= LONGEST_CACHED]
        new = dict(zip(short, self.merge_many(short)))
        if len(self.known) + len(new) > self.room:
            self.forget()
        self.known |= new
        return new | {p: np.array(self.merge(p), "<u4").tobytes() for p in pieces if len(p) > LONGEST_CACHED}

    def encode(self, texts: list[bytes], classes: np.ndarray) -> list[bytes]:
        """Packed ids of each text."""
        joined = b"".join(texts)
        ends = np.cumsum([len(t) for t in texts])
        starts = np.r_[0, ends[:-1]]
        cuts = boundaries(joined, starts, classes)
        firsts = np.searchsorted(cuts, starts)
        lasts = np.r_[firsts[1:], len(cuts)]
        edges = np.r_[cuts, len(joined)]
        pieces = []
        for at in range(0, len(cuts), STRETCH):
            some = edges[at : at + STRETCH + 1].tolist()
            pieces += [joined[a:b] for a, b in zip(some, some[1:])]
        ids = list(map(self.known.get, pieces))
        if lacking := [i for i, x in enumerate(ids) if x is None]:
            new = self.learn({pieces[i] for i in lacking})
            for i in lacking:
                ids[i] = new[pieces[i]]
        return [b"".join(ids[a:b]) for a, b in zip(firsts.tolist(), lasts.tolist())]

    def forget(self) -> None:
        """Empty the cache but for the vocabulary."""
        self.known = {token: rank.to_bytes(4, "little") for token, rank in self.ranks.items()}

    def decode(self, packed: bytes) -> bytes:
        return b"".join(map(self.tokens.__getitem__, np.frombuffer(packed, "<u4").tolist()))


@lru_cache(maxsize=4)
def tokenizer(path: str) -> ByteBpe:
    return ByteBpe(path)


def _groups(lengths: list[int], room: int) -> Iterator[tuple[int, int]]:
    first, total = 0, 0
    for i, n in enumerate(lengths):
        if total and total + n > room:
            yield first, i
            first, total = i, 0
        total += n
    if first < len(lengths):
        yield first, len(lengths)


def _give_back() -> None:
    """Return to the system what this process has freed. Spark keeps a worker after its task, beside the stages that
    follow, and the allocators would keep most of it."""
    pa.default_memory_pool().release_unused()
    if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):  # glibc has it
        trim(0)


def encode(docs: DataFrame, path: str | None = None, digests: bool = False) -> DataFrame:
    """`docs` with ids (array of int) and token_count, or with digests only: doc_id, n_tokens, ids_sha256, decoded_sha256.

    A null text counts as empty and has no ids. Long texts are taken whole, in batches of their own. Other columns
    are kept in the first form, and replaced if they have the names of the new ones. A worker holds one group of texts
    at a time, and keeps only the vocabulary when its task ends.
    """
    if path is None:
        from planar import _tokenizer_assets

        path = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    classes = code_point_classes()
    edges = np.flatnonzero(np.diff(classes, prepend=255))
    runs = (edges.tolist(), classes[edges].tolist())

    def coded(batch: pa.RecordBatch, bpe: ByteBpe, own: np.ndarray) -> pa.RecordBatch:
        texts = [t or b"" for t in batch.column("text").cast(pa.large_binary()).to_pylist()]
        packed = bpe.encode(texts, own)
        if digests:
            out = [(len(ids) // 4, hashlib.sha256(ids).hexdigest(), hashlib.sha256(bpe.decode(ids)).hexdigest()) for ids in packed]
            columns = [pa.array([x[i] for x in out], t) for i, t in enumerate((pa.int64(), pa.string(), pa.string()))]
            return pa.RecordBatch.from_arrays([batch.column("doc_id"), *columns], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])
        counts = pa.array([len(ids) // 4 for ids in packed], pa.int64())
        names = [c for c in batch.schema.names if c not in ("ids", "token_count")]
        return pa.RecordBatch.from_arrays([*[batch.column(c) for c in names], pa.array([np.frombuffer(ids, "<i4") for ids in packed], pa.list_(pa.int32())), counts], names=[*names, "ids", "token_count"])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = np.repeat(np.array(runs[1], np.uint8), np.diff(np.r_[runs[0], 0x110000]))
        bpe = tokenizer(path)
        try:
            for batch in batches:
                lengths = pc.fill_null(pc.binary_length(batch.column("text")), 0).to_pylist()
                for a, b in _groups(lengths, BATCH_BYTES):
                    yield coded(batch.slice(a, b - a), bpe, own)
        finally:
            batch = None  # freed before the allocators are asked
            bpe.forget()
            _give_back()

    if digests:
        kind = docs.schema["doc_id"].dataType.simpleString()
        return docs.select("doc_id", "text").mapInArrow(work, f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string")
    kept = docs.drop("ids", "token_count")
    schema = kept.limit(0).selectExpr("*", "cast(null as array<int>) ids", "cast(0 as long) token_count").schema
    return kept.mapInArrow(work, schema)


def decode(encoded: DataFrame, path: str | None = None) -> DataFrame:
    """`encoded` with decoded (binary): the bytes of each row's ids; null ids give no bytes."""
    if path is None:
        from planar import _tokenizer_assets

        path = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    kept = encoded.drop("decoded")
    schema = kept.limit(0).selectExpr("*", "cast(null as binary) decoded").schema

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = tokenizer(path)
        for batch in batches:
            found = [b"".join(map(bpe.tokens.__getitem__, ids or ())) for ids in batch.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(found, pa.binary())], names=[*batch.schema.names, "decoded"])

    return kept.mapInArrow(work, schema)
