"""Exact deduplication by Grace hash partitioning.

1. Every scan partition collapses its own copies: one row for each distinct text with the
   smallest id, and one packed row that names the class of each of its documents. So a group
   that holds a third of all rows shuffles as one row for each block of documents.
2. The class rows are dealt out by a hash of the text. A task holds them in an
   open-addressing table that compares complete contents; once the table is over its budget,
   the rows go to spill files by further bits of the hash, and each file is treated in turn.
3. What each block must know of its classes goes back to it, and it names the row that stays.

Spill files are scratch of one task, deleted at its end like those of Spark's own sort; no
other task reads them. The blocks of step 1 are written to the shared folder once.

Defined cases: null texts count as empty; texts are equal when identical after each run of
white space became one space; of equal texts the smallest doc_id stays, a null doc_id only if
all are null, and of repeated ids one row; an empty table gives no rows; other columns are
ignored. `deduplicate` keeps one row of each group by the same rules, decided for each row.
"""

from __future__ import annotations

import os
import pickle
import tempfile
from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialize, pack, releasing, shuffle_partitions, text_or_empty, unpack

NO_ID = np.iinfo(np.int64).max  # stands for a null id: it never wins against another
BLOCK_CHARS = 32_000_000
BUDGET = 48_000_000
#: Ids up to which an anti-join broadcasts them (16 bytes each); beyond, both sides are shuffled.
BROADCAST_IDS = 2_000_000


def normalized(column: str = "text"):
    return F.regexp_replace(text_or_empty(column), r"[\x20\x09-\x0D]+", " ")


class OpenTable:
    """Open addressing with linear probing; a slot names a class, and whole contents are compared."""

    def __init__(self, slots: int = 1 << 10):
        self.slots = [-1] * slots
        self.hashes: list[int] = []
        self.contents: list[bytes] = []
        self.best: list[tuple] = []  # smallest (doc_id, block, class in block)
        self.size: list[int] = []
        self.members: list[list[tuple[int, int]]] = []
        self.bytes = 0

    def find(self, h: int, content: bytes) -> tuple[int, int]:
        """(slot, class), the class -1 if the content is new."""
        mask = len(self.slots) - 1
        at = (h ^ (h >> 29)) & mask
        while (k := self.slots[at]) >= 0:
            if self.hashes[k] == h and self.contents[k] == content:
                return at, k
            at = (at + 1) & mask
        return at, -1

    def insert(self, at: int, h: int, content: bytes) -> int:
        k = self.slots[at] = len(self.hashes)
        self.hashes.append(h)
        self.contents.append(content)
        self.best.append((NO_ID, NO_ID, NO_ID))
        self.size.append(0)
        self.members.append([])
        self.bytes += len(content) + 200
        if 2 * len(self.hashes) > len(self.slots):
            self._grow()
        return k

    def _grow(self) -> None:
        mask = 2 * len(self.slots) - 1
        self.slots = [-1] * (mask + 1)
        for k, h in enumerate(self.hashes):
            at = (h ^ (h >> 29)) & mask
            while self.slots[at] >= 0:
                at = (at + 1) & mask
            self.slots[at] = k


def grace(rows: Iterable[tuple], budget: int = BUDGET, fanout: int = 16, depth: int = 0, folder: str | None = None) -> Iterator[tuple]:
    """For each row (hash, content, block, class, smallest id, count): (block, class, keep_id, group size, wins).

    Rows whose content the table holds already are always merged into it, so copies never
    overflow; only a new content that finds the table full goes to a spill file.
    """
    table = OpenTable()
    spills: list = []
    with tempfile.TemporaryDirectory(dir=folder, prefix="grace_") as scratch:
        try:
            for row in rows:
                h, content, block, number, doc, count = row
                at, k = table.find(h, content)
                if k < 0:
                    if table.bytes + len(content) > budget and table.hashes and depth < 12:
                        if not spills:
                            spills = [open(os.path.join(scratch, str(i)), "wb") for i in range(fanout)]
                        pickle.dump(row, spills[(h >> (4 * depth)) % fanout], pickle.HIGHEST_PROTOCOL)
                        continue
                    k = table.insert(at, h, content)
                table.best[k] = min(table.best[k], (doc, block, number))
                table.size[k] += count
                table.members[k].append((block, number))
                table.bytes += 48
            for k, best in enumerate(table.best):
                for member in table.members[k]:
                    yield (*member, best[0], table.size[k], member == best[1:])
            del table
            for f in spills:
                f.close()
                if os.path.getsize(f.name):
                    yield from grace(_spilled(f.name), budget, fanout, depth + 1, scratch)
                os.remove(f.name)
        finally:
            for f in spills:
                f.close()


def _spilled(path: str) -> Iterator[tuple]:
    with open(path, "rb") as f:
        while True:
            try:
                yield pickle.load(f)
            except EOFError:
                return


BLOCKS = "kind int, block long, h long, content binary, number int, doc long, count long, docs binary, classes binary, digests binary, rows binary"
VERDICT = "block long, number int, keep_id long, group_size long, wins boolean"
GROUPS = "doc_id long, keep_id long, group_size long, kept boolean, text_sha256 string"


def exact_groups(df: DataFrame, id_column: str = "doc_id", text_column: str = "text", budget: int = BUDGET, block_chars: int = BLOCK_CHARS, row_column: str | None = None) -> DataFrame:
    """One row for each document: doc_id, keep_id, group_size, kept, text_sha256.

    `row_column`: a long that tells the rows of `df` apart; it comes last in the answer, as `row`.
    """
    n = shuffle_partitions(df.sparkSession)
    marks = [F.col(row_column).cast("long").alias("row")] if row_column else []
    docs = df.select(F.col(id_column).cast("long").alias("doc"), F.encode(normalized(text_column), "UTF-8").alias("content"), *marks).select("doc", "content", F.xxhash64("content").alias("h"), F.unhex(F.sha2("content", 256)).alias("digest"), F.spark_partition_id().alias("part"), *(["row"] if row_column else []))

    def collapse(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        part = seq = chars = 0
        number: dict[bytes, int] = {}
        best: list[int] = []
        count: list[int] = []
        of: list[tuple[int, bytes]] = []
        ids: list[int] = []
        classes: list[int] = []
        rows: list[int] = []

        def flush():
            nonlocal number, best, count, of, ids, classes, rows, chars, seq
            block = (part << 24) + seq
            contents, m = list(number), len(number)
            # The first of the documents with the smallest id is the block's candidate.
            for at in range(0, m, 4096):
                b = min(m, at + 4096)
                yield pd.DataFrame({"kind": 0, "block": block, "h": [x[0] for x in of[at:b]], "content": contents[at:b], "number": range(at, b), "doc": best[at:b], "count": count[at:b], "docs": None, "classes": None, "digests": None, "rows": None})
            yield pd.DataFrame({"kind": [1], "block": [block], "h": [0], "content": [None], "number": [0], "doc": [0], "count": [0], "docs": [pack(ids, "<i8")], "classes": [pack(classes, "<i4")], "digests": [b"".join(x[1] for x in of)], "rows": [pack(rows, "<i8")]})
            number, best, count, of, ids, classes, rows, chars, seq = {}, [], [], [], [], [], [], 0, seq + 1

        for frame in frames:
            if row_column:
                numbers = iter(frame["row"].tolist())
            for doc, content, h, digest, part in zip(frame["doc"].astype("Int64").fillna(NO_ID).tolist(), frame["content"], frame["h"].tolist(), frame["digest"], frame["part"].tolist()):
                k = number.get(content)
                if k is None:
                    k = number[bytes(content)] = len(number)
                    best.append(doc)
                    count.append(0)
                    of.append((h, bytes(digest)))
                    chars += len(content)
                count[k] += 1
                best[k] = min(best[k], doc)
                ids.append(doc)
                classes.append(k)
                if row_column:
                    rows.append(next(numbers))
                if chars + 16 * len(ids) >= block_chars:
                    yield from flush()
        if ids:
            yield from flush()

    blocks = materialize(docs.mapInPandas(releasing(collapse), BLOCKS), "exact")

    def merge(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        rows = (row for f in frames for row in zip(f["h"].tolist(), map(bytes, f["content"]), f["block"].tolist(), f["number"].tolist(), f["doc"].tolist(), f["count"].tolist()))
        held = []
        for made in grace(rows, budget):
            held.append(made)
            if len(held) >= 20_000:
                yield pd.DataFrame(held, columns=["block", "number", "keep_id", "group_size", "wins"])
                held = []
        if held:
            yield pd.DataFrame(held, columns=["block", "number", "keep_id", "group_size", "wins"])

    verdicts = blocks.where("kind = 0").select("h", "content", "block", "number", "doc", "count").repartition(n, "h").mapInPandas(releasing(merge), VERDICT)

    def settle(members: pd.DataFrame, verdict: pd.DataFrame) -> pd.DataFrame:
        v = verdict.sort_values("number")
        keep, size, wins = (v[c].to_numpy() for c in ("keep_id", "group_size", "wins"))
        ids, classes = unpack(members["docs"].iloc[0], "<i8"), unpack(members["classes"].iloc[0], "<i4")
        digests = members["digests"].iloc[0].hex()
        own = ids == keep[classes]
        candidates = np.nonzero(own & wins[classes].astype(bool))[0]
        _, first = np.unique(classes[candidates], return_index=True)
        kept = np.zeros(len(ids), bool)
        kept[candidates[first]] = True
        known = lambda x: pd.Series(x, dtype="Int64").mask(x == NO_ID)
        made = pd.DataFrame({"doc_id": known(ids), "keep_id": known(keep[classes]), "group_size": size[classes], "kept": kept, "text_sha256": [digests[64 * k : 64 * k + 64] for k in classes.tolist()]})
        return made.assign(row=unpack(members["rows"].iloc[0], "<i8")) if row_column else made

    members = blocks.where("kind = 1").select("block", "docs", "classes", "digests", "rows")
    return members.groupBy("block").cogroup(verdicts.groupBy("block")).applyInPandas(settle, GROUPS + (", row long" if row_column else ""))


def deduplicate(df: DataFrame, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """The rows that stay, with all columns of `df`.

    Rows are told apart by a number written beside them once, so repeated and null ids lose just
    the rows that `exact_groups` doesn't keep, also where `df` would come in another order again.
    """
    row = "_row"
    while row in map(str.lower, df.columns):
        row += "_"
    numbered = materialize(df.withColumn(row, F.monotonically_increasing_id()), "numbered")
    dropped = materialize(exact_groups(numbered, id_column, text_column, row_column=row).where("not kept").select(F.col("row").alias("_dropped")), "dropped")
    few = dropped.count() <= BROADCAST_IDS
    return numbered.join(F.broadcast(dropped) if few else dropped, numbered[row] == dropped["_dropped"], "left_anti").drop(row)
