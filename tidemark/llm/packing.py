"""Packing token streams by vector bin packing with the dot-product heuristic.

Every item has three demands: tokens, segments (1) and loss-bearing tokens; a sequence has a limit for
each.  A bin is filled by taking, among the items that still fit in all three, the one whose demand has
the largest dot product with the room left (both as shares of the limits).  When nothing fits, the gap is
closed by cutting an item, since documents may be cut freely; documents longer than a sequence give whole
sequences first.  The last tokens of a task go into sequences whose lengths are powers of two, which need
no padding.

Which tokens bear loss is told by an optional mask column; without it all do.  Cuts follow the running sum
of the mask, so a piece takes as many tokens as both the tokens and the loss that are left allow.

One narrow pass: tokenizing and packing run in the same task, nothing is shuffled, and each task holds at
most POOL open items.  Tokenizing goes through a bounded table from blank-free stretches of text to ids:
the tokenizer drops white space and never merges across it, so a text's ids are those of its stretches.

Cases: a null or empty text is its end id alone; repeated rows are packed each; an empty table gives an
empty result; other columns are ignored; where a mask or one of its elements is null, loss is borne.
"""

from __future__ import annotations

import os
import re
import zlib
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import lean, small_batches

_CLOSING = re.compile(rb"([a-z])([.,;:!?])(?=[ \n])")
POOL = 2000
_GROUP = 2_000_000
_SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


@dataclass(frozen=True)
class Limits:
    tokens: int = 4096
    segments: int = 512
    loss: int = 4096


class _Numbers(dict):
    """stretch -> number; a new one gets the next number and waits in ``pending``."""

    def __init__(self):
        super().__init__()
        self.pending: list[bytes] = []

    def __missing__(self, stretch: bytes) -> int:
        n = self[stretch] = len(self)
        self.pending.append(stretch)
        return n


class StretchTokenizer:
    """ids of texts through a table of blank-free stretches, emptied when it has ``limit`` of them.

    Stretches that are one run of letters, or that and one closing mark, are tokenized many at a time in
    one string: their pieces end where a token ends a word, which is checked by count; all others, and
    strings where the count is off, go one by one."""

    limit = 500_000
    _MARKS = frozenset(".,;:!?")

    def __init__(self, tokenizer_json: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_str(tokenizer_json)
        vocab = self.tokenizer.get_vocab()
        self.ends = np.zeros(max(vocab.values()) + 1, bool)
        self.ends[[i for t, i in vocab.items() if t.endswith("</w>")]] = True
        self.clear()

    def clear(self) -> None:
        self.numbers = _Numbers()
        self.start = self.length = np.empty(0, np.int64)
        self.flat = np.empty(0, np.uint32)

    def _learn(self, stretches: list[bytes]) -> None:
        base, n = len(self.start), len(stretches)
        start, length = np.zeros(n, np.int64), np.zeros(n, np.int64)
        parts, size = [self.flat], len(self.flat)
        plain, ends, place, rest = [], [], [], []
        for i, s in enumerate(stretches):
            t = s.decode("utf-8")
            if t.isalpha():
                ends.append(1)
            elif t[-1] in self._MARKS and t[:-1].isalpha():
                t = t[:-1] + " " + t[-1]
                ends.append(2)
            else:
                rest.append(i)
                continue
            plain.append(t)
            place.append(i)
        for k in range(0, len(plain), 2048):
            own = place[k : k + 2048]
            ids = np.array(self.tokenizer.encode(" ".join(plain[k : k + 2048]), add_special_tokens=False).ids, np.uint32)
            stops = np.flatnonzero(self.ends[ids]) + 1
            want = np.cumsum(ends[k : k + 2048])
            if len(stops) != want[-1]:
                rest += own
                continue
            stops = stops[want - 1]
            length[own] = np.diff(stops, prepend=0)
            start[own] = size + stops - length[own]
            parts.append(ids)
            size += len(ids)
        for k in range(0, len(rest), 2048):
            part = rest[k : k + 2048]
            for i, e in zip(part, self.tokenizer.encode_batch_fast([stretches[i].decode("utf-8") for i in part], add_special_tokens=False)):
                parts.append(np.array(e.ids, np.uint32))
                start[i], length[i] = size, len(parts[-1])
                size += length[i]
        self.flat = np.concatenate(parts)
        assert base + n == len(self.numbers)
        self.start, self.length = np.concatenate([self.start, start]), np.concatenate([self.length, length])

    def encode(self, texts: list[bytes]) -> list[np.ndarray]:
        """uint32 ids of each text."""
        if len(self.numbers) > self.limit:
            self.clear()
        number = self.numbers.__getitem__
        found = []
        for t in texts:
            if b"<|" not in t:  # special tokens are case-sensitive
                # the tokenizer lower-cases, and a closing mark after a letter is a piece of its own
                t = _CLOSING.sub(rb"\1 \2", t.lower())
            words = t.split()
            found.append(np.fromiter(map(number, words), np.int64, len(words)))
        if self.numbers.pending:
            self._learn(self.numbers.pending)
            self.numbers.pending = []
        out = []
        for at in found:
            n = self.length[at]
            ends = np.cumsum(n)
            total = int(ends[-1]) if len(ends) else 0
            out.append(self.flat[np.arange(total) + np.repeat(self.start[at] - (ends - n), n)])
        return out


@lru_cache(maxsize=1)
def shared_tokenizer(tokenizer_json: str) -> StretchTokenizer:
    """The worker's own tokenizer: its table serves all tasks that the worker runs."""
    return StretchTokenizer(tokenizer_json)


def _loss(ids: np.ndarray, mask: np.ndarray | None) -> int:
    return len(ids) if mask is None else int(np.count_nonzero(mask))


def _prefix(ids: np.ndarray, mask: np.ndarray | None, tokens: int, loss: int) -> int:
    """Most tokens from the front within both limits."""
    if mask is None:
        return min(len(ids), tokens, loss)
    return int(np.searchsorted(np.cumsum(mask[:tokens], dtype=np.int64), loss, "right"))


class Packer:
    """Open items and the sequences made of them; ``rows``: doc_id, start, length, crc32, doc_tokens,
    sequence, offset, loss-bearing tokens."""

    def __init__(self, limits: Limits, least_piece: int, first_sequence: int):
        if min(limits.tokens, limits.segments, limits.loss) < 1:
            raise ValueError(f"limits must be positive: {limits}")
        self.limits, self.least, self.sequence = limits, least_piece, first_sequence
        self.items: list[tuple[int, int, np.ndarray, int, np.ndarray | None]] = []  # doc_id, start, ids, doc_tokens, mask
        self.rows: list[tuple] = []

    def add(self, doc_id, ids: np.ndarray, mask: np.ndarray | None = None) -> None:
        """``mask``: for each token whether it bears loss; None: all do."""
        n, at, lim = len(ids), 0, self.limits
        while at < n:
            # copies, as a view would keep the whole document
            part, own = ids[at:], None if mask is None else mask[at:]
            take = _prefix(part, own, lim.tokens, lim.loss)
            own = None if own is None else own[:take].copy()
            piece = (doc_id, at, part[:take].copy() if take < n else ids, n, own)
            if take == lim.tokens or (own is None and take == lim.loss):
                self._close([piece])  # nothing more fits beside it
            else:
                self.items.append(piece)
            at += take

    def _close(self, pieces) -> None:
        offset = 0
        for doc_id, start, ids, n, mask in pieces:
            self.rows.append((doc_id, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes()), n, self.sequence, offset, _loss(ids, mask)))
            offset += len(ids)
        self.sequence += 1

    def pack(self, last: bool = False) -> None:
        """Fill bins until fewer than half of POOL items are open; at the end, all."""
        items, lim = self.items, self.limits
        size = np.array([len(x[2]) for x in items], np.float64)
        loss = np.array([_loss(x[2], x[4]) for x in items], np.float64)
        alive = np.ones(len(items), bool)
        cap = np.array([lim.tokens, lim.segments, lim.loss], np.float64)
        left = len(items)
        tokens = float(size.sum())
        while left and (tokens >= lim.tokens if last else left > POOL // 2):
            room = cap.copy()
            pieces = []
            while room[1] >= 1:
                fits = alive & (size <= room[0]) & (loss <= room[2])
                if not fits.any():
                    break
                share = room / cap
                # demands: size tokens, one segment, loss loss-bearing tokens
                dot = np.where(fits, size / cap[0] * share[0] + share[1] / cap[1] + loss / cap[2] * share[2], -1.0)
                k = int(dot.argmax())
                pieces.append(items[k])
                alive[k] = False
                left -= 1
                room -= (size[k], 1.0, loss[k])
            if room[0] >= self.least and room[1] >= 1 and left:
                k, gap = self._longest_prefix(items, alive, size, int(room[0]), int(room[2]))
                if gap >= self.least:
                    doc_id, start, ids, n, mask = items[k]
                    head, rest = (None, None) if mask is None else (mask[:gap], mask[gap:])
                    pieces.append((doc_id, start, ids[:gap], n, head))
                    items[k] = (doc_id, start + gap, ids[gap:], n, rest)
                    size[k] -= gap
                    loss[k] -= _loss(ids[:gap], head)
            tokens -= sum(len(p[2]) for p in pieces)
            self._close(pieces)
        self.items = [x for x, a in zip(items, alive) if a]
        if last:
            self._tail()

    @staticmethod
    def _longest_prefix(items, alive, size, tokens: int, loss: int) -> tuple[int, int]:
        """Of the open items, none of which fits, the one that fills most of a gap, and by how many tokens;
        among equals the largest."""
        order = np.argsort(np.where(alive, -size, 1.0), kind="stable")[: int(alive.sum())]
        best, same = (int(order[0]), 0), False
        for k in order:
            if size[k] <= best[1] or best[1] == tokens:
                break
            if items[k][4] is None and same:  # without a mask all that do not fit give the same
                continue
            take = _prefix(items[k][2], items[k][4], tokens, loss)
            same |= items[k][4] is None
            if take > best[1]:
                best = (int(k), take)
        return best

    def _tail(self) -> None:
        """Fewer tokens than one sequence are left: sequences of falling powers of two."""
        queue, self.items = self.items[::-1], []
        total = sum(len(x[2]) for x in queue)
        borne = [np.ones(len(x[2]), bool) if x[4] is None else x[4] for x in reversed(queue)]
        running = np.cumsum(np.concatenate([np.zeros(1, bool), *borne]), dtype=np.int64)
        while total:
            at = len(running) - 1 - total
            want = min(1 << (total.bit_length() - 1), 1 << (self.limits.tokens.bit_length() - 1))
            while running[at + want] - running[at] > self.limits.loss:
                want >>= 1
            pieces, got = [], 0
            while got < want and len(pieces) < self.limits.segments:
                doc_id, start, ids, n, mask = queue.pop()
                take = min(len(ids), want - got)
                head, rest = (None, None) if mask is None else (mask[:take], mask[take:])
                pieces.append((doc_id, start, ids[:take], n, head))
                if take < len(ids):
                    queue.append((doc_id, start + take, ids[take:], n, rest))
                got += take
            self._close(pieces)
            total -= got


def _mask(value: pa.Scalar, n: int) -> np.ndarray | None:
    """The mask of n tokens, of which the last is the end id."""
    if not value.is_valid:
        return None
    found = value.values.fill_null(1).to_numpy(zero_copy_only=False) != 0
    if len(found) == n - 1:
        found = np.append(found, True)
    if len(found) != n:
        raise ValueError(f"a mask of {len(found)} elements for {n - 1} tokens and an end id")
    return found


def pack(docs: DataFrame, tokenizer_json: str, end_id: int = 2, limits: Limits = Limits(), least_piece: int = 16, mask_col: str | None = None) -> DataFrame:
    """One row for each piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset.

    ``mask_col``: an array column, for each token of the text whether it bears loss (0 or false: it does
    not); one more element may speak for the end id, which bears loss otherwise.  With it, the rows also
    have loss_tokens."""
    schema = _SCHEMA + (", loss_tokens long" if mask_col else "")
    names = [f.split()[0] for f in schema.split(", ")]

    def run(batches):
        tokenizer = shared_tokenizer(tokenizer_json)
        packer = Packer(limits, least_piece, TaskContext.get().partitionId() << 40)

        def out():
            rows, packer.rows = packer.rows, []
            return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], pa.int64()) for i in range(len(names))], names)

        for batch in batches:
            texts, ids = batch.column("text").cast(pa.binary()), batch.column("doc_id").to_pylist()
            masks = batch.column("mask") if mask_col else None
            i, n = 0, len(ids)
            while i < n:
                part, size, first = [], 0, i
                while i < n and size < _GROUP:
                    part.append(texts[i].as_py() or b"")
                    size += len(part[-1])
                    i += 1
                for k, x in enumerate(tokenizer.encode(part), first):
                    packer.add(ids[k], np.append(x, np.uint32(end_id)), _mask(masks[k], len(x) + 1) if mask_col else None)
                    if len(packer.items) >= POOL:
                        packer.pack()
                if packer.rows:
                    yield out()
        packer.pack(last=True)
        if packer.rows:
            yield out()

    small_batches(docs.sparkSession)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", *([F.col(mask_col).cast("array<int>").alias("mask")] if mask_col else []))
    return rows.mapInArrow(lean(run, tokenizer=True), schema)
