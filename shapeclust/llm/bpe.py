"""Byte-level BPE as a lazily determinised transducer, and streaming decoding by an incremental UTF-8 machine.

Encoding reads bytes from left to right. For each prefix exactly one token can end its encoding: the one that is
compatible with the token that ends the prefix before it, where two tokens are compatible if merging would leave the
seam between them alone. A configuration therefore holds, for each earlier position from which a token may still grow,
the trie node reached since and the tokens pending up to it. What all of them share is settled and is emitted, so
lookahead is bounded by the longest token. Configurations are numbered when first met and their moves are kept in a
table; the table and the memo of whole pieces are emptied at a size, so memory is bounded.

Null and empty texts have no tokens; a text of any length is encoded whole, piece by piece.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterable, Iterator
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batches_of


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


def merge_greedily(piece: bytes, ranks: dict[bytes, int], below: int | None = None) -> list[bytes]:
    """The definition: again and again join the neighbours whose union has the lowest rank (the leftmost of equals)."""
    parts = [piece[i : i + 1] for i in range(len(piece))]
    while len(parts) > 1:
        best = min(((ranks[u], i) for i in range(len(parts) - 1) if (u := parts[i] + parts[i + 1]) in ranks and (below is None or ranks[u] < below)), default=None)
        if best is None:
            break
        parts[best[1] : best[1] + 2] = [parts[best[1]] + parts[best[1] + 1]]
    return parts


class BpeTransducer:
    """Encodes pieces; `states` and `moves` grow as texts need them."""

    MAX_MOVES, MAX_MEMO = 800_000, 400_000

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.bytes_of = {r: t for t, r in ranks.items()}
        self.split: dict[int, tuple[int, int]] = {}
        for token, rank in ranks.items():
            if len(token) > 1:
                ways = [(token[:i], token[i:]) for i in range(1, len(token)) if token[:i] in ranks and token[i:] in ranks and max(ranks[token[:i]], ranks[token[i:]]) < rank]
                parts = ways[0] if len(ways) == 1 else merge_greedily(token, ranks, rank)
                if len(parts) == 2:
                    self.split[rank] = (ranks[parts[0]], ranks[parts[1]])
        self.joined = {pair: t for t, pair in self.split.items()}
        self.children: dict[int, int] = {}  # node << 8 | byte: node; the root is 0
        self.token_at: list[int] = [-1]
        for token, rank in ranks.items():
            if len(token) == 1 or rank in self.split:
                node = 0
                for b in token:
                    key = node << 8 | b
                    nxt = self.children.get(key)
                    if nxt is None:
                        nxt = self.children[key] = len(self.token_at)
                        self.token_at.append(-1)
                    node = nxt
                self.token_at[node] = rank
        self.inner = {key >> 8 for key in self.children}  # nodes from which a longer token can grow
        self.fits: dict[tuple[int, int], bool] = {}
        self._clear()

    def _clear(self) -> None:
        self.numbers: dict[tuple, int] = {}
        self.states: list[tuple] = []
        self.moves: dict[int, tuple[int, tuple[int, ...]]] = {}
        self.memo: dict[str, tuple[int, ...]] = {}
        self.start = self._number((-1, ((0, ()),)))

    def _number(self, state: tuple) -> int:
        n = self.numbers.get(state)
        if n is None:
            n = self.numbers[state] = len(self.states)
            self.states.append(state)
        return n

    def compatible(self, left: int, right: int) -> bool:
        """Whether merging keeps the seam: replay both sides' own merges in the order of rank, at the seam only."""
        if left < 0:
            return True
        known = self.fits.get((left, right))
        if known is not None:
            return known
        a, b = [left], [right]  # from the whole token down to the byte at the seam
        while a[-1] in self.split:
            a.append(self.split[a[-1]][1])
        while b[-1] in self.split:
            b.append(self.split[b[-1]][0])
        i, j, good = len(a) - 1, len(b) - 1, True
        while good:
            seam = self.joined.get((a[i], b[j]))
            rise_a = a[i - 1] if i else None
            rise_b = b[j - 1] if j else None
            if seam is not None and (rise_a is None or seam < rise_a) and (rise_b is None or seam <= rise_b):
                good = False  # of equal ranks the leftmost merge comes first
            elif rise_a is None and rise_b is None:
                break
            elif rise_b is None or (rise_a is not None and rise_a <= rise_b):
                i -= 1
            else:
                j -= 1
        if len(self.fits) > self.MAX_MOVES:
            self.fits.clear()
        self.fits[left, right] = good
        return good

    def _move(self, number: int, byte: int) -> tuple[int, tuple[int, ...]]:
        settled, alive = self.states[number]
        children, inner, token_at = self.children, self.inner, self.token_at
        grown, end = [], None
        for node, pending in alive:  # the longest candidate first
            to = children.get(node << 8 | byte)
            if to is None:
                continue
            if to in inner:
                grown.append((to, pending))
            if end is None:
                token = token_at[to]
                if token >= 0 and self.compatible(pending[-1] if pending else settled, token):
                    end = pending + (token,)
        if end is None:
            raise ValueError("the vocabulary lacks a single byte")
        grown.append((0, end))
        shared = min([len(p) for _, p in grown])
        for _, p in grown:
            while p[:shared] != end[:shared]:
                shared -= 1
        out = end[:shared]
        if shared:
            settled = out[-1]
            grown = [(n, p[shared:]) for n, p in grown]
        for _, p in grown:
            if not p:
                break
        else:
            settled = -2  # what came before matters only where a token may follow it
        found = self.moves[number << 8 | byte] = self._number((settled, tuple(grown))), out
        return found

    def encode_piece(self, piece: bytes) -> tuple[int, ...]:
        if len(self.moves) > self.MAX_MOVES:
            self._clear()
        state, ids, moves = self.start, [], self.moves
        for b in piece:
            step = moves.get(state << 8 | b) or self._move(state, b)
            state = step[0]
            if step[1]:
                ids.extend(step[1])
        ids.extend(self.states[state][1][-1][1])  # the last position's own tokens
        return tuple(ids)

    def encode(self, pieces: Iterable[str]) -> list[int]:
        """Ids of all pieces, each encoded by itself."""
        memo, out = self.memo, []
        for p in pieces:
            got = memo.get(p)
            if got is None:
                got = self.encode_piece(p.encode())
                memo = self.memo
                if len(p) < 64:
                    if len(memo) >= self.MAX_MEMO:
                        memo.clear()
                    memo[p] = got
            out.append(got)
        return list(chain.from_iterable(out))


class Utf8Machine:
    """Follows UTF-8 byte by byte: `need` continuation bytes are due, the next of them within [low, high]."""

    def __init__(self):
        self.need, self.low, self.high = 0, 0x80, 0xBF

    def step(self, b: int) -> bool:
        """Whether `b` may stand here; after a byte that may not, the machine is at a boundary."""
        if self.need:
            good = self.low <= b <= self.high
            self.need, self.low, self.high = (self.need - 1 if good else 0), 0x80, 0xBF
            return good
        if b < 0x80:
            return True
        if 0xC2 <= b <= 0xDF:
            self.need = 1
        elif 0xE0 <= b <= 0xEF:
            self.need, self.low, self.high = 2, 0xA0 if b == 0xE0 else 0x80, 0x9F if b == 0xED else 0xBF
        elif 0xF0 <= b <= 0xF4:
            self.need, self.low, self.high = 3, 0x90 if b == 0xF0 else 0x80, 0x8F if b == 0xF4 else 0xBF
        else:
            return False
        return True


class StreamDecoder:
    """Ids in, text out: bytes of a character that is not complete yet wait for the next call."""

    def __init__(self, bytes_of: dict[int, bytes]):
        self.bytes_of, self.held, self.raw = bytes_of, b"", hashlib.sha256()

    def feed(self, ids: Iterable[int]) -> str:
        new = b"".join(map(self.bytes_of.__getitem__, ids))
        self.raw.update(new)
        data = self.held + new
        cut = len(data)
        for back in range(1, min(3, len(data)) + 1):  # only the last three bytes can belong to an open character
            b = data[-back]
            if b >= 0xC0:
                machine = Utf8Machine()
                if all([machine.step(x) for x in data[-back:]]) and machine.need:
                    cut = len(data) - back
                break
            if b < 0x80:
                break
        self.held = data[cut:]
        return data[:cut].decode("utf-8", "replace")

    def close(self) -> str:
        left, self.held = self.held, b""
        return left.decode("utf-8", "replace")


@lru_cache(maxsize=2)
def transducer(path: str) -> BpeTransducer:
    """One per worker process and vocabulary; what it has learnt serves all its tasks."""
    return BpeTransducer(read_ranks(path))


def encode_and_decode(docs: DataFrame, ranks_path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text", chunk: int = 4096) -> DataFrame:
    """Per document: n_tokens, sha256 of the decimal ids joined by a space, sha256 of the decoded bytes, and whether the
    streamed text equals the input."""
    schema = pa.schema([(id_col, pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string()), ("round_trip", pa.bool_())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine, find = transducer(ranks_path), regex.compile(pattern).findall
        name = [str(i) for i in range(max(machine.bytes_of, default=0) + 1)]
        for batch in batches:
            for at in range(0, batch.num_rows, 500):
                out = []
                part = batch.slice(at, 500)
                for ident, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                    ids = machine.encode(find(text or ""))
                    decoder, same, seen = StreamDecoder(machine.bytes_of), True, 0
                    for i in range(0, len(ids), chunk):
                        said = decoder.feed(ids[i : i + chunk])
                        same, seen = same and text.startswith(said, seen), seen + len(said)
                    same = same and not decoder.close() and seen == len(text or "")
                    out.append((ident, len(ids), hashlib.sha256(" ".join(map(name.__getitem__, ids)).encode()).hexdigest(), decoder.raw.hexdigest(), same))
                yield batches_of(out, schema)

    return docs.select(F.col(id_col).cast("bigint").alias(id_col), text_col).mapInArrow(run, f"{id_col} bigint, n_tokens bigint, ids_sha256 string, decoded_sha256 string, round_trip boolean")


def encode_ids(docs: DataFrame, ranks_path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document its ids as an array."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine, find = transducer(ranks_path), regex.compile(pattern).findall
        for batch in batches:
            ids = [np.array(machine.encode(find(t or "")), dtype=np.int32) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids, pa.list_(pa.int32()))], names=[id_col, "ids"])

    return docs.select(F.col(id_col).cast("bigint").alias(id_col), text_col).mapInArrow(run, f"{id_col} bigint, ids array<int>")
