"""Exact top-k by inner product, exhaustively and term at a time.

Queries and candidates are dealt into blocks of bounded size by a hash of the id, and each
cell of the grid (query block, candidate block) is one group. In a cell the candidates form
postings (dimension -> rows and weights); every query scatters its weights times the postings
into its row of a dense score array, one dimension after the other. A partition selection
finds the cell's k best, and a window over the cells' best merges them.

Defined cases: vectors that are null or hold null or non-finite components, and rows with a
null id, take no part; a shorter vector has zeros at the end; a row of the query's own id is
no candidate; scores beyond a long are held at its limits; ties go to the smaller id, repeated
ids give repeated rows; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

FOUND = "query_id long, vec_id long, score long"
_LONG = np.iinfo(np.int64)


def integer_vectors(df: DataFrame, id_column: str = "vec_id", vector_column: str = "embedding", scale: int = 256) -> DataFrame:
    """(id, v): floor(scale * x) of each component as a long."""
    v = F.col(vector_column)
    usable = F.col(id_column).isNotNull() & v.isNotNull() & ~F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x.cast("double")) == float("inf")))
    return df.where(F.coalesce(usable, F.lit(False))).select(F.col(id_column).cast("long").alias("id"), F.transform(v, lambda x: F.floor(x.cast("double") * scale)).alias("v"))


def _flat(vectors: pd.Series) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, dimension, weight) of all components that aren't zero, by dimension."""
    sizes = np.fromiter(map(len, vectors), np.int64, len(vectors))
    row = np.repeat(np.arange(len(vectors)), sizes)
    dimension = np.arange(len(row)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
    weight = np.concatenate([np.asarray(v, np.int64) for v in vectors]) if len(row) else np.empty(0, np.int64)
    some = np.nonzero(weight)[0]
    some = some[np.argsort(dimension[some], kind="stable")]
    return row[some], dimension[some], weight[some]


def _terms(dimension: np.ndarray) -> dict[int, tuple[int, int]]:
    found, first = np.unique(dimension, return_index=True)
    return {int(t): (int(a), int(b)) for t, a, b in zip(found, first, np.append(first[1:], len(dimension)))}


def scores(queries: pd.Series, candidates: pd.Series) -> np.ndarray:
    """Dense (query, candidate) scores, accumulated one term after the other."""
    qr, qd, qw = _flat(queries)
    cr, cd, cw = _flat(candidates)
    of_query, postings = _terms(qd), _terms(cd)
    terms = max(1, len(of_query))
    large = len(qw) and len(cw) and float(np.abs(qw.astype(float)).max()) * float(np.abs(cw.astype(float)).max()) * terms >= 2.0**62
    out = np.zeros((len(queries), len(candidates)), object if large else np.int64)
    for t, (a, b) in of_query.items():
        if t not in postings:
            continue
        x, y = postings[t]
        q, c = (qw[a:b], cw[x:y]) if not large else (qw[a:b].astype(object), cw[x:y].astype(object))
        rows, columns = qr[a:b], cr[x:y]
        if len(rows) == len(queries) and len(columns) == len(candidates):
            out += np.outer(q, c)
        else:
            out[np.ix_(rows, columns)] += np.outer(q, c)
    return np.clip(out, _LONG.min, _LONG.max).astype(np.int64) if large else out


def select(query_ids: np.ndarray, candidate_ids: np.ndarray, score: np.ndarray, k: int) -> pd.DataFrame:
    """The k best of each query; `candidate_ids` ascend, so that ties fall to the smaller one."""
    out = []
    for q, row in zip(query_ids.tolist(), score):
        own_a, own_b = np.searchsorted(candidate_ids, q), np.searchsorted(candidate_ids, q, "right")
        others = np.concatenate((row[:own_a], row[own_b:])) if own_b > own_a else row
        ids = np.concatenate((candidate_ids[:own_a], candidate_ids[own_b:])) if own_b > own_a else candidate_ids
        n = len(others)
        if not n:
            continue
        if n > k:
            least = others[np.argpartition(others, n - k)[n - k]]
            near = np.nonzero(others >= least)[0]
        else:
            near = np.arange(n)
        best = near[np.lexsort((near, -1 - others[near]))][:k]  # -1 - x turns the order without overflow
        out.append((np.full(len(best), q), ids[best], others[best]))
    if not out:
        return pd.DataFrame({"query_id": pd.Series(dtype="int64"), "vec_id": pd.Series(dtype="int64"), "score": pd.Series(dtype="int64")})
    return pd.DataFrame({"query_id": np.concatenate([x[0] for x in out]), "vec_id": np.concatenate([x[1] for x in out]), "score": np.concatenate([x[2] for x in out])})


def top_k(df: DataFrame, k: int = 5, every: int = 50, id_column: str = "vec_id", vector_column: str = "embedding", scale: int = 256, query_block: int = 2048, candidate_block: int | None = None) -> DataFrame:
    """query_id, rank, vec_id, score of the k best candidates of each row whose id `every` divides."""
    vectors = integer_vectors(df, id_column, vector_column, scale)
    is_query = F.col("id") % every == 0
    counts = df.select(F.count("*").alias("n"), F.count(F.when(F.col(id_column) % every == 0, 1)).alias("q")).first()
    block = candidate_block or min(8192, max(256, counts["n"] // 128))
    columns, rows = max(1, -(-counts["n"] // block)), max(1, -(-counts["q"] // query_block))
    deal = lambda name, seed, n: F.pmod(F.xxhash64("id", F.lit(seed)), F.lit(n)).cast("int").alias(name)
    all_of = lambda name, n: F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias(name)
    candidates = vectors.select("id", "v", deal("column", 1, columns), all_of("line", rows))
    queries = vectors.where(is_query).select("id", "v", deal("line", 2, rows), all_of("column", columns))

    def cell(q: pd.DataFrame, c: pd.DataFrame) -> pd.DataFrame:
        c = c.sort_values("id", kind="stable")
        return select(q["id"].to_numpy(), c["id"].to_numpy(), scores(q["v"], c["v"]), k)

    found = queries.groupBy("line", "column").cogroup(candidates.groupBy("line", "column")).applyInPandas(cell, FOUND)
    order = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
