"""Byte-level BPE encoding and decoding with a hierarchical-bitmap rank queue.

Each pre-token is merged by a queue that keeps one bucket per merge rank. A bucket holds
positions of a linked list of symbols; a bitmap of three levels marks the buckets that are
not empty, and find-first-set picks the lowest rank. An entry whose symbol has changed since
it was queued is stale and skipped. The cost of a pre-token of n bytes is O(n log n), so a
text without any white space is no special case.

Short pre-tokens share a queue whose buckets are taken some ranks at a time, as arrays: find-first-set
gives the lowest span of ranks that waits, and of what waits there each pre-token merges its own lowest
rank, all its places at once. What it holds of higher ranks waits on, stale entries are skipped. Pre-tokens
don't touch each other, so this is the order of the one-by-one queue.

Defined results: a null text counts as empty, an empty text has no ids, and the digests are
those of no bytes; repeated rows give repeated results; other columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import itertools
import re
import sys
from array import array

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajengine.llm.common import small_batches, texts_of, together

#: Characters with the Unicode property White_Space (fixed values).
WHITE = "\t-\r \\x85\\xa0\\u1680\\u2000-\\u200a\\u2028\\u2029\\u202f\\u205f\\u3000"
#: Texts of these characters alone are split by narrower classes: the letters and numbers among them
#: (fixed values of Unicode).
NARROW = "\x00-\u024f\u2010-\u2027\u2030-\u205e\u20ac"
LETTERS = "A-Za-z\xaa\xb5\xba\xc0-\xd6\xd8-\xf6\xf8-\u024f"
NUMBERS = "0-9\xb2\xb3\xb9\xbc-\xbe"
#: A worker remembers the ids of so many pre-tokens, in each of two generations, none longer than CACHE_CHARS.
CACHE_ENTRIES = 100_000
CACHE_CHARS = 64
#: Characters of text that are encoded together, and bytes of pre-tokens that share a queue.
BLOCK_CHARS = 2_000_000
QUEUE_BYTES = 1_000_000
#: A pre-token of more bytes has a queue of its own.
LONG_BYTES = 256
#: Ranks that a shared queue takes at a time, as a power of two.
SPAN_BITS = 7


class RankQueue:
    """Buckets by rank below a bitmap of three levels, 64 ways each."""

    def __init__(self, ranks: int):
        self.bits0 = [0] * ((ranks >> 6) + 1)
        self.bits1 = [0] * ((ranks >> 12) + 1)
        self.bits2 = 0
        self.buckets: list[list[int] | None] = [None] * ranks

    def open(self, rank: int) -> list[int]:
        """Marks a rank as waiting, with an empty bucket."""
        word, group = rank >> 6, rank >> 12
        self.bits0[word] |= 1 << (rank & 63)
        self.bits1[group] |= 1 << (word & 63)
        self.bits2 |= 1 << group
        self.buckets[rank] = bucket = []
        return bucket

    def take(self) -> tuple[int, list[int]] | None:
        """Removes the lowest waiting rank with its bucket, leftmost position first."""
        top = self.bits2
        if not top:
            return None
        group = (top & -top).bit_length() - 1
        x = self.bits1[group]
        word = (group << 6) + (x & -x).bit_length() - 1
        x = self.bits0[word]
        rank = (word << 6) + (x & -x).bit_length() - 1
        self.bits0[word] = x & (x - 1)
        if not self.bits0[word]:
            self.bits1[group] &= self.bits1[group] - 1
            if not self.bits1[group]:
                self.bits2 &= top - 1
        bucket = self.buckets[rank]
        self.buckets[rank] = None
        bucket.sort()
        return rank, bucket


class SpanQueue:
    """Positions by span of ranks below a bitmap of two levels, 64 ways each; positions move as arrays."""

    def __init__(self, ranks: int):
        spans = (ranks >> SPAN_BITS) + 1
        self.waiting: list[list[np.ndarray]] = [[] for _ in range(spans)]
        self.far: list[list[tuple[np.ndarray, np.ndarray]]] = [[] for _ in range((spans >> 6) + 1)]
        self.bits1 = [0] * len(self.far)
        self.bits0 = 0
        self.group = 0

    def put(self, at: np.ndarray, rank: np.ndarray) -> None:
        """What falls in another group of 64 spans is dealt to them when that group is the lowest."""
        span = rank >> SPAN_BITS
        near = span >> 6 == self.group
        if not near.all():
            other, far_at, far_span = (span >> 6)[~near], at[~near], span[~near]
            order = np.argsort(other, kind="stable")
            other = other[order]
            cuts = [0, *(np.flatnonzero(other[1:] != other[:-1]) + 1).tolist(), len(other)]
            far_at, far_span = far_at[order], far_span[order]
            for lo, hi in itertools.pairwise(cuts):
                g = int(other[lo])
                self.far[g].append((far_at[lo:hi], far_span[lo:hi]))
                self.bits0 |= 1 << g
            at, span = at[near], span[near]
        if len(at):
            self._deal(at, span)

    def _deal(self, at: np.ndarray, span: np.ndarray) -> None:
        order = np.argsort(span, kind="stable")
        at, span = at[order], span[order]
        cuts = [0, *(np.flatnonzero(span[1:] != span[:-1]) + 1).tolist(), len(span)]
        g = int(span[0]) >> 6
        for lo, hi in itertools.pairwise(cuts):
            s = int(span[lo])
            self.waiting[s].append(at[lo:hi])
            self.bits1[g] |= 1 << (s & 63)
        self.bits0 |= 1 << g

    def take(self) -> tuple[int, np.ndarray] | None:
        """Removes the lowest span that waits, with its distinct positions in order."""
        if not self.bits0:
            return None
        g = self.group = (self.bits0 & -self.bits0).bit_length() - 1
        if self.far[g]:
            at, span = (np.concatenate(c) for c in zip(*self.far[g], strict=True))
            self.far[g] = []
            self._deal(at, span)
        x = self.bits1[g]
        s = (g << 6) + (x & -x).bit_length() - 1
        self.bits1[g] = x & (x - 1)
        if not self.bits1[g]:
            self.bits0 &= self.bits0 - 1
        found, self.waiting[s] = self.waiting[s], []
        at = np.sort(found[0] if len(found) == 1 else np.concatenate(found))
        return s, at[np.concatenate(([True], at[1:] != at[:-1]))]


class Recent:
    """A bounded memo of two generations: what is used again outlives a change of generation."""

    def __init__(self, size: int):
        self.size, self.new, self.old = size, {}, {}

    def put(self, key, value) -> None:
        if len(self.new) >= self.size:
            self.old, self.new = self.new, {}
        self.new[key] = value


class ByteBpe:
    """A tokenizer from a ranks file and a pre-token pattern."""

    def __init__(self, path: str, pattern: str):
        with open(path, "rb") as lines:
            self.ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        top = max(self.ranks.values(), default=-1) + 1
        self.symbols = [b""] * top
        for symbol, rank in self.ranks.items():
            self.symbols[rank] = symbol
        self.longest = max(map(len, self.ranks), default=0)
        self.queue, self.spans = RankQueue(top), SpanQueue(top)
        self._pair_table()
        self.byte_pairs = np.full(1 << 16, -1, np.int64)
        for symbol, rank in self.ranks.items():
            if len(symbol) == 2:
                self.byte_pairs[symbol[0] << 8 | symbol[1]] = rank
        own = pattern.replace("[^\\s", f"[^{WHITE}").replace("\\S", f"[^{WHITE}]").replace("\\s", f"[{WHITE}]")
        self.pattern = regex.compile(own)
        self.wide = re.compile(f"[^{NARROW}]")
        narrow = own.replace("\\p{L}\\p{N}]", f"{LETTERS}{NUMBERS}]").replace("\\p{L}", f"[{LETTERS}]").replace("\\p{N}", f"[{NUMBERS}]")
        self.narrow = None if "\\p" in narrow else re.compile(narrow)
        self.memo = Recent(CACHE_ENTRIES)

    def _pair_table(self) -> None:
        """Sorted codes of the pairs of symbols that merge, with their ranks, from all cuts of all symbols."""
        rank_of = self.ranks.get
        found = []
        early = set()  # ranks that may wait before the symbol of a higher rank is used up
        for symbol, rank in self.ranks.items():
            for cut in range(1, len(symbol)):
                left = rank_of(symbol[:cut])
                if left is not None and (right := rank_of(symbol[cut:])) is not None:
                    found.append((left << 32 | right, rank))
                    early |= {x for x in (left, right) if x > rank}
        found.sort()
        self.pair_codes = np.array([c for c, _ in found], np.int64)
        self.pair_ranks = np.array([r for _, r in found], np.int64)
        self.early = np.zeros(len(self.symbols), bool)
        self.early[list(early)] = True
        self.byte_ranks = np.array([rank_of(bytes([b]), -1) for b in range(256)], np.int64)

    def _pair_rank(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Rank of each pair of symbols, or -1."""
        code = left << 32 | right
        if not len(self.pair_codes):
            return np.full(len(code), -1, np.int64)
        place = np.minimum(np.searchsorted(self.pair_codes, code), len(self.pair_codes) - 1)
        return np.where(self.pair_codes[place] == code, self.pair_ranks[place], -1)

    def merge_short(self, tokens: list[bytes]) -> list[bytes]:
        """The packed ids of each pre-token; all share one queue, taken by spans of ranks."""
        queue = self.spans
        size = np.fromiter(map(len, tokens), np.int64, len(tokens))
        n = int(size.sum())
        if not n:
            return [b""] * len(tokens)
        starts = np.cumsum(size) - size
        token = np.repeat(np.arange(len(tokens)), size)
        symbol = self.byte_ranks[np.frombuffer(b"".join(tokens), np.uint8)]
        end, before = np.arange(1, n + 1), np.arange(-1, n)
        border = np.zeros(n + 1, bool)
        border[starts] = border[n] = True
        pair = np.full(n + 1, -1, np.int64)
        pair[: n - 1] = np.where(border[1:n], -1, self._pair_rank(symbol[:-1], symbol[1:]))
        live = np.ones(n, bool)
        first = np.flatnonzero(pair >= 0)
        if len(first):
            queue.put(first, pair[first])
        while (best := queue.take()) is not None:
            span, at = best
            rank = pair[at]
            fresh = rank >> SPAN_BITS == span
            if not fresh.all():
                at, rank = at[fresh], rank[fresh]
            if not len(at):
                continue
            # Each pre-token's lowest rank here; positions are in order, so pre-tokens are too.
            owner = token[at]
            heads = np.flatnonzero(np.concatenate(([True], owner[1:] != owner[:-1])))
            if len(heads) < len(at):
                run = np.diff(np.append(heads, len(at)))
                now = rank == np.repeat(np.minimum.reduceat(rank, heads), run)
                if self.early[rank[now]].any():
                    # A pair with this symbol may have a lower rank: only the leftmost place, then look again.
                    chosen = np.flatnonzero(now)
                    lead = np.concatenate(([True], owner[chosen[1:]] != owner[chosen[:-1]]))
                    now[chosen[~lead & self.early[rank[chosen]]]] = False
                if not now.all():
                    queue.put(at[~now], rank[~now])
                    at, rank = at[now], rank[now]
                # Places that overlap: from the left, every other one.
                touch = np.concatenate(([False], end[at[:-1]] == at[1:]))
                if touch.any():
                    count = np.arange(len(at))
                    begun = np.maximum.accumulate(np.where(touch, 0, count))
                    use = (count - begun) % 2 == 0
                    at, rank = at[use], rank[use]
            right = end[at]
            after = end[right]
            end[at], symbol[at], pair[right], live[right] = after, rank, -1, False
            more = ~border[after]
            follow = at[more]
            before[after[more]] = follow
            pair[at] = -1
            pair[follow] = self._pair_rank(symbol[follow], symbol[after[more]])
            inner = at[~border[at]]
            ahead = before[inner]
            pair[ahead] = self._pair_rank(symbol[ahead], symbol[inner])
            changed = np.concatenate((follow, ahead))
            ranks = pair[changed]
            known = ranks >= 0
            if known.any():
                queue.put(changed[known], ranks[known])
        ids = symbol[live].astype("<u4").tobytes()
        stops = (4 * np.cumsum(np.add.reduceat(live, starts, dtype=np.int64) * (size > 0))).tolist()
        return [ids[lo:hi] for lo, hi in zip([0, *stops], stops)]

    def merge_long(self, tokens: list[bytes]) -> list[list[int]]:
        """The ids of each pre-token; all go through one queue, rank by rank, as one linked list with borders."""
        ranks, longest, queue = self.ranks, self.longest, self.queue
        text = b"".join(tokens)
        n = len(text)
        end = list(range(1, n + 1))  # of the symbol that starts here
        before = list(range(-1, n))  # start of the symbol before
        starts = np.zeros(n + 1, np.uint8)
        starts[np.cumsum([0, *map(len, tokens)])] = 1
        border = starts.tobytes()
        buckets, rank_of, is_open = queue.buckets, ranks.get, queue.open
        codes = np.frombuffer(text, np.uint8).astype(np.intp)
        first = np.full(n + 1, -1, np.int64)  # rank of the pair that starts here
        if n > 1:
            first[: n - 1] = np.where(starts[1:n] == 1, -1, self.byte_pairs[codes[:-1] << 8 | codes[1:]])
        pair = first.tolist()
        order = np.argsort(first, kind="stable")
        order = order[np.searchsorted(first[order], 0) :]
        cuts = np.flatnonzero(np.diff(first[order])) + 1
        for same in np.split(order, cuts) if len(order) else ():
            is_open(pair[same[0]]).extend(same.tolist())
        while (best := queue.take()) is not None:
            rank, bucket = best
            for done, i in enumerate(bucket):
                if pair[i] != rank:  # stale
                    continue
                j = end[i]
                k = end[j]
                end[i], pair[j] = k, -1
                lowest = rank
                if border[k]:
                    pair[i] = -1
                else:
                    before[k] = i
                    to = end[k]
                    r = rank_of(text[i:to]) if to - i <= longest else None
                    if r is None:
                        pair[i] = -1
                    else:
                        pair[i] = r
                        (buckets[r] or is_open(r)).append(i)
                        lowest = r
                if not border[i]:
                    at = before[i]
                    r = rank_of(text[at:k]) if k - at <= longest else None
                    if r is None:
                        pair[at] = -1
                    elif pair[at] != r:
                        pair[at] = r
                        (buckets[r] or is_open(r)).append(at)
                        lowest = min(lowest, r)
                if lowest < rank:  # that pair comes before the rest of this bucket
                    rest = bucket[done + 1 :]
                    if rest:
                        (buckets[rank] or is_open(rank)).extend(rest)
                    break
        out, i = [], 0
        for t in tokens:
            stop, ids = i + len(t), []
            while i < stop:
                ids.append(ranks[text[i : end[i]]])
                i = end[i]
            out.append(ids)
        return out

    def merge(self, token: bytes) -> list[int]:
        whole = self.ranks.get(token)
        return [whole] if whole is not None else self.merge_long([token])[0]

    def split(self, text: str) -> list[str]:
        """The pre-tokens of a text."""
        return (self.pattern if self.narrow is None or self.wide.search(text) else self.narrow).findall(text)

    def _merge(self, missing, tokens: dict[str, bytes]) -> None:
        """Adds the packed ids of the missing pre-tokens to tokens, and to the memo."""
        names, raws, size = [], [], 0

        def settle() -> None:
            for name, data in zip(names, self.merge_short(raws), strict=True):
                tokens[name] = data
                if len(name) <= CACHE_CHARS:
                    self.memo.put(name, data)

        for name in missing:
            raw = name.encode()
            if len(raw) > LONG_BYTES:
                tokens[name] = packed(self.merge_long([raw])[0])
                continue  # too long to remember
            names.append(name)
            raws.append(raw)
            size += len(raw)
            if size >= QUEUE_BYTES:
                settle()
                names, raws, size = [], [], 0
        settle()

    def encode_packed_all(self, texts: list[str]):
        """For each text its ids as little-endian unsigned 32-bit integers.

        Texts are taken in blocks of bounded size, whose unknown pre-tokens share a queue.
        """
        block, size = [], 0
        for text in texts:
            block.append(text)
            size += len(text)
            if size >= BLOCK_CHARS:
                yield from self._block(block)
                block, size = [], 0
        yield from self._block(block)

    def _block(self, texts: list[str]):
        memo, whole_of = self.memo, self.ranks.get
        cut = [self.split(t) for t in texts]
        here, missing = {}, []
        new, old = memo.new.get, memo.old.get
        for token in set().union(*cut):
            data = new(token)
            if data is None:
                data = old(token)
                if data is None:
                    whole = whole_of(token.encode())
                    if whole is None:
                        missing.append(token)
                        continue
                    data = whole.to_bytes(4, "little")
                memo.put(token, data)
                new, old = memo.new.get, memo.old.get
            here[token] = data
        self._merge(missing, here)
        for tokens in cut:
            yield b"".join(map(here.__getitem__, tokens))

    def encode_packed(self, text: str) -> bytes:
        return next(iter(self.encode_packed_all([text])))

    def encode(self, text: str) -> list[int]:
        return unpacked(self.encode_packed(text)).tolist()

    def decode(self, ids) -> bytes:
        return b"".join(map(self.symbols.__getitem__, ids))


def packed(ids: list[int]) -> bytes:
    out = array("I", ids)
    if sys.byteorder == "big":
        out.byteswap()
    return out.tobytes()


def unpacked(data: bytes) -> array:
    ids = array("I", data)
    if sys.byteorder == "big":
        ids.byteswap()
    return ids


_OPEN: dict[tuple[str, str], ByteBpe] = {}


def tokenizer(path: str, pattern: str) -> ByteBpe:
    """One tokenizer for each worker process."""
    if (path, pattern) not in _OPEN:
        _OPEN[path, pattern] = ByteBpe(path, pattern)
    return _OPEN[path, pattern]


def _rows(batch: pa.RecordBatch, most: int = 500):
    """A batch of id lists in parts of few rows."""
    return (batch.slice(at, most) for at in range(0, batch.num_rows, most))


def encode_documents(docs: DataFrame, path: str, pattern: str, keep_ids: bool = True, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Encodes and decodes whole texts.

    Returns (id, ids array<int> if keep_ids, n_tokens, ids_sha256, decoded_sha256). One pass, no shuffle.
    """

    def run(batches):
        bpe = tokenizer(path, pattern)
        for b in together(batches, 1, BLOCK_CHARS):
            columns = [b.column(0)], [], [], [], []
            for data in bpe.encode_packed_all(texts_of(b.column(1))):
                ids = unpacked(data)
                columns[1].append(ids if keep_ids else None)
                columns[2].append(len(ids))
                columns[3].append(hashlib.sha256(data).hexdigest())
                columns[4].append(hashlib.sha256(bpe.decode(ids)).hexdigest())
            kinds = [None, pa.list_(pa.int32()), pa.int64(), pa.string(), pa.string()]
            names = [b.schema.names[0], "ids", "n_tokens", "ids_sha256", "decoded_sha256"]
            arrays = [columns[0][0], *(pa.array(c, k) for c, k in zip(columns[1:], kinds[1:], strict=True))]
            use = [0, 1, 2, 3, 4] if keep_ids else [0, 2, 3, 4]
            yield pa.RecordBatch.from_arrays([arrays[i] for i in use], [names[i] for i in use])

    source = small_batches(docs).select(F.col(id_col), F.col(text_col))
    kind = source.schema[0].dataType.simpleString()
    ids = "ids array<int>, " if keep_ids else ""
    return source.mapInArrow(run, f"`{id_col}` {kind}, {ids}n_tokens long, ids_sha256 string, decoded_sha256 string")


def decode_documents(encoded: DataFrame, path: str, pattern: str, id_col: str = "doc_id") -> DataFrame:
    """(id, decoded binary) of rows with an ids column; a null list decodes to no bytes."""

    def run(batches):
        bpe = tokenizer(path, pattern)
        for b in itertools.chain.from_iterable(_rows(b) for b in batches):
            out = [bpe.decode(x or ()) for x in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out, pa.binary())], [b.schema.names[0], "decoded"])

    source = small_batches(encoded).select(F.col(id_col), "ids")
    return source.mapInArrow(run, f"`{id_col}` {source.schema[0].dataType.simpleString()}, decoded binary")
