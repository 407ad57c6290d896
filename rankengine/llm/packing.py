"""Packing documents into training sequences by vector bin packing.

Whole sequences are cut off a long document first. What is left of each document is an item
with three demands (tokens, one segment, loss-bearing tokens); the dot-product heuristic
puts each item, longest first, into the open sequence whose remaining capacities point most
in the item's direction. Sequences that stay open are topped up by cutting pieces off the
emptiest one; what no full sequence can take ends in sequences of a power of two in length,
which need no padding. Every scan partition packs its own rows, so no row moves.

Defined cases: a null text is empty and has the end id alone; repeated rows and null ids are
packed as documents of their own; an empty table has no pieces; other columns are ignored.
All tokens bear loss unless a column gives the length of each document's prompt in tokens, whose
tokens bear none (a null or negative length is 0); pieces then have their loss-bearing tokens.
A limit on segments or loss-bearing tokens that a sequence meets first closes it; the closed
sequence is cut into powers of two as well.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import releasing, text_or_empty
from .words import chunks, piece_encoder

PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


class Sequence:
    """An open sequence: pieces (item, start, length) and what each limit still allows."""

    __slots__ = ("pieces", "room")

    def __init__(self, limits: np.ndarray):
        self.pieces: list[tuple[int, int, int]] = []
        self.room = limits.copy()

    def add(self, item: int, start: int, demand: np.ndarray) -> None:
        self.pieces.append((item, start, int(demand[0])))
        self.room -= demand


class VectorPacker:
    """Places items under limits on (tokens, segments, loss-bearing tokens).

    An item is (key, start, length); `prompts` has the first loss-bearing token of a key, if not 0; `closed` gets the pieces of each finished sequence.
    `open_bins` bounds how many sequences are open at a time, and so the memory.
    """

    def __init__(self, tokens: int = 4096, segments: int = 1024, loss: int = 4096, open_bins: int = 64):
        if tokens & (tokens - 1):
            raise ValueError("the sequence length must be a power of two")
        self.limits = np.array([tokens, segments, loss], np.int64)
        self.open_bins = open_bins
        self.open: list[Sequence] = []
        self.closed: list[list[tuple[int, int, int]]] = []
        self.prompts: dict[int, int] = {}

    def free(self, key: int, start: int) -> int:
        """How many tokens from `start` on bear no loss."""
        return max(0, self.prompts.get(key, 0) - start)

    def loss(self, key: int, start: int, length: int) -> int:
        return max(0, length - self.free(key, start))

    def _demand(self, key: int, start: int, length: int) -> np.ndarray:
        return np.array([length, 1, self.loss(key, start, length)], np.int64)

    def place(self, items: list[tuple[int, int, int]]) -> None:
        """Items are (key, start, length), each within the limits."""
        scale = 1.0 / self.limits
        for key, start, length in sorted(items, key=lambda x: (-x[2], x[0], x[1])):
            demand = self._demand(key, start, length)
            if self.open:
                # The dot product of demand and room, over the room's length: the direction decides, not the size.
                room = np.array([s.room for s in self.open])
                score = (room * scale) @ (demand * scale) / np.maximum(np.linalg.norm(room * scale, axis=1), 1e-12)
                score[(room < demand).any(axis=1)] = -1
                best = int(score.argmax())
                if score[best] >= 0:
                    self._put(best, key, start, demand)
                    continue
            if len(self.open) >= self.open_bins:
                self._close(min(range(len(self.open)), key=lambda k: self.open[k].room[0]))
            self.open.append(Sequence(self.limits))
            self._put(len(self.open) - 1, key, start, demand)

    def _put(self, k: int, key: int, start: int, demand: np.ndarray) -> None:
        self.open[k].add(key, start, demand)
        if self.open[k].room[0] == 0:
            self.closed.append(self.open.pop(k).pieces)

    def _close(self, k: int) -> None:
        """Top the sequence up from the emptiest one, then finish it."""
        own = self.open.pop(k)
        while own.room[0] and self.open:
            donor = max(self.open, key=lambda s: s.room[0])
            item, start, length = donor.pieces.pop()
            # The start of a piece moves: what of it bears no loss, and as much more as the loss limit allows.
            allowed = int(min(length, own.room[0], self.free(item, start) + own.room[2])) if own.room[1] > 0 else 0
            if allowed <= 0:
                donor.pieces.append((item, start, length))
                break
            cut = self._demand(item, start, allowed)
            own.add(item, start, cut)
            donor.room += np.array([allowed, 0 if allowed < length else 1, cut[2]])
            if allowed < length:
                donor.pieces.append((item, start + allowed, length - allowed))
            elif not donor.pieces:
                self.open.remove(donor)
        self._finish(own.pieces, int(self.limits[0] - own.room[0]))

    def _finish(self, pieces: list[tuple[int, int, int]], used: int) -> None:
        if used == self.limits[0]:
            self.closed.append(pieces)
            return
        queue = pieces[::-1]
        for bit in range(used.bit_length() - 1, -1, -1):
            need = 1 << bit
            if not used & need:
                continue
            part = []
            while need:
                item, start, length = queue.pop()
                take = min(length, need)
                part.append((item, start, take))
                need -= take
                if take < length:
                    queue.append((item, start + take, length - take))
            self.closed.append(part)

    def flush(self) -> None:
        while self.open:
            self._close(min(range(len(self.open)), key=lambda k: self.open[k].room[0]))


def pack(df: DataFrame, tokenizer: str, end: int = 2, id_column: str = "doc_id", text_column: str = "text", tokens: int = 4096, segments: int = 1024, loss: int = 4096, keep_ids: bool = False, prompt_column: str | None = None) -> DataFrame:
    """Pieces of all documents; `keep_ids` adds the pieces' ids themselves, `prompt_column` (tokens without loss at a document's start) their loss-bearing tokens."""
    docs = df.select(F.col(id_column).cast("long").alias("doc_id"), text_or_empty(text_column).alias("text"), F.spark_partition_id().alias("part"), *([F.coalesce(F.col(prompt_column).cast("long"), F.lit(0)).alias("prompt")] if prompt_column else []))
    schema = PIECES + (", ids array<int>" if keep_ids else "") + (", loss_tokens long" if prompt_column else "")

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        encoder = piece_encoder(tokenizer)
        packer = VectorPacker(tokens, segments, loss)
        held: dict[int, list] = {}  # number of a document: [doc_id, ids, tokens not yet out]
        number = sequence = part = 0

        def out() -> pd.DataFrame | None:
            nonlocal sequence
            rows = []
            for pieces in packer.closed:
                at = 0
                for key, start, length in pieces:
                    doc, ids, _ = held[key]
                    own = ids[start : start + length]
                    rows.append((doc, start, length, zlib.crc32(own.data), len(ids), (part << 36) + sequence, at) + ((own.tolist(),) if keep_ids else ()) + ((packer.loss(key, start, length),) if prompt_column else ()))
                    at += length
                    held[key][2] -= length
                sequence += 1
            for key in {k for pieces in packer.closed for k, _, _ in pieces}:
                if not held[key][2]:
                    del held[key]
                    packer.prompts.pop(key, None)
            packer.closed = []
            if not rows:
                return None
            made = pd.DataFrame(rows, columns=[f.split()[0] for f in schema.split(", ")])
            return made.astype({"doc_id": "Int64"})

        for frame in frames:
            if not len(frame):
                continue
            part = int(frame["part"].iloc[0])
            texts, keys = frame["text"].tolist(), [None if pd.isna(d) else int(d) for d in frame["doc_id"]]
            prompts = frame["prompt"].tolist() if prompt_column else [0] * len(texts)
            for a, b in chunks(texts, 4_000_000):
                items = []
                at = 0
                for x, y in chunks(texts[a:b]):
                    ids, counts = encoder.encode(texts[a + x : a + y], end)
                    ids, at = ids.astype("<u4"), 0
                    for doc, n, prompt in zip(keys[a + x : a + y], counts.tolist(), prompts[a + x : a + y]):
                        held[number] = [doc, ids[at : at + n], n]
                        if prompt > 0:
                            packer.prompts[number] = prompt
                        at += n
                        whole = n - n % tokens if loss >= tokens else 0
                        packer.closed += [[(number, s, tokens)] for s in range(0, whole, tokens)]
                        s = whole
                        while s < n:
                            length = min(tokens, n - s, packer.free(number, s) + loss)
                            items.append((number, s, length))
                            s += length
                        number += 1
                packer.place(items)
                if (made := out()) is not None:
                    yield made
                for key in held:  # what waits in an open sequence must not hold its whole chunk
                    held[key][1] = held[key][1].copy()
        packer.flush()
        if (made := out()) is not None:
            yield made

    return docs.mapInPandas(releasing(run), schema)
