"""Approximate nearest neighbours by a hash-prefix forest.

A tree is the sorted array of its rows' hash strings (signs of random projections). A query descends in every
tree to the longest prefix it shares with any string, then ascends in all trees in step, one bit shorter at
a time, and gathers the rows under its prefix until they are ``share`` of the rows; these are compared by
exact inner products. A level is always taken whole, so that equal vectors are found together.

Rows are packed into blocks of bounded size without regard to their values, each block with a forest of its
own; blocks of queries meet blocks of rows, and each query's best of all blocks are merged. No task holds
more than one block of each kind, and no value can make a block larger.

Defined results: vectors that are null, zero or hold null or non-finite components take no part, nor do
vectors of another length than most (of equally frequent lengths, the larger); null ids take no part; rows
with the query's own id are never its neighbours; equal scores are ordered by vec_id; of repeated rows each
counts. Without queries or candidates the result is empty.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window
from pyspark.sql import functions as F

from . import common

TREES, BITS, SHARE, SEED = 256, 24, 0.4, 11
#: A query's candidates in a block are at least so many times the neighbours wanted, if it has them.
TIMES = 15
BLOCK_ROWS, BLOCK_QUERIES = 16384, 1024


def usable(vector: Column) -> Column:
    """Not null, no null or non-finite component, not all zero."""
    odd = F.exists(vector, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == F.lit(float("inf"))))
    return F.coalesce(vector.isNotNull() & ~odd & F.exists(vector, lambda x: x != 0), F.lit(False))


def _pack(batches):
    """All rows of the task as one block: its number, the ids and the vectors' bytes."""
    import numpy as np
    import pyarrow as pa
    from pyspark import TaskContext

    ids, vectors = [], []
    for batch in batches:
        ids.append(batch.column(0).to_numpy(zero_copy_only=False).astype(np.int64))
        vectors.append(batch.column(1).flatten().to_numpy(zero_copy_only=False).astype(np.float64))
    if ids and sum(map(len, ids)):
        number = TaskContext.get().partitionId()
        columns = [pa.array([number], pa.int64()), pa.array([np.concatenate(ids).tobytes()], pa.binary()), pa.array([np.concatenate(vectors).tobytes()], pa.binary())]
        yield pa.RecordBatch.from_arrays(columns, names=["block", "ids", "vectors"])


def hash_strings(x, trees: int, bits: int):
    """The hash string of each row (columns) in each tree (rows), first bit highest; 8, 16, 24 or 32 bits."""
    import numpy as np

    planes = np.random.default_rng(SEED).standard_normal((x.shape[1], trees * bits)).astype(np.float32)
    x = x.astype(np.float32)
    out = np.zeros((trees, len(x)), dtype=np.uint32)
    for at in range(0, len(x), 2048):
        signs = (x[at : at + 2048] @ planes > 0).reshape(-1, trees, bits)
        for byte in range(0, bits, 8):
            out[:, at : at + 2048] = out[:, at : at + 2048] << np.uint32(8) | np.packbits(signs[:, :, byte : byte + 8], axis=2)[:, :, 0].T
    return out


class Forest:
    def __init__(self, x, trees: int = TREES, bits: int = BITS):
        import numpy as np

        self.x, self.rough, self.bits = x, x.astype(np.float32), bits
        self.reach = float(np.sqrt((x * x).sum(axis=1)).max())
        keys = hash_strings(x, trees, bits)
        self.order = np.argsort(keys, axis=1).astype(np.int32)
        self.keys = np.take_along_axis(keys, self.order, axis=1)

    def _under(self, strings, length: int):
        """First and last + 1 place, in each tree, of the rows that share ``length`` bits with each query."""
        import numpy as np

        rest = np.uint32((1 << (self.bits - length)) - 1)
        low, high = strings & ~rest, strings | rest
        return np.stack([np.searchsorted(k, s) for k, s in zip(self.keys, low, strict=True)]), np.stack([np.searchsorted(k, s, side="right") for k, s in zip(self.keys, high, strict=True)])

    def candidates(self, queries, share: float, k: int):
        """Rows under the prefixes of each query, in step from the longest shared prefix up."""
        import numpy as np

        trees, n = self.keys.shape
        strings = hash_strings(queries, trees, self.bits)
        seen = np.zeros((len(queries), n), dtype=bool)
        wanted = min(n, max(TIMES * k, int(np.ceil(share * n))))
        waiting = np.arange(len(queries))
        for length in range(self.bits, -1, -1):
            first, end = self._under(strings[:, waiting], length)
            # a prefix's rows are among those of a shorter one, so a level is gathered only if it can have enough
            done = np.zeros(len(waiting), dtype=bool)
            for j in np.flatnonzero((end - first).sum(axis=0) >= wanted):
                row = seen[waiting[j]]
                row[np.concatenate([o[a:b] for o, a, b in zip(self.order, first[:, j], end[:, j], strict=True)])] = True
                done[j] = np.count_nonzero(row) >= wanted
            waiting = waiting[~done]
            if not len(waiting):
                break
        return seen

    def search(self, queries, query_ids, ids, k: int, share: float):
        """(query id, id, score) of each query's best ``k`` candidates of this block."""
        import numpy as np

        for q, own, seen in zip(queries, query_ids, self.candidates(queries, share, k), strict=True):
            at = np.flatnonzero(seen & (ids != own))
            if not len(at):
                continue
            if len(at) > k:
                score = self.rough[at] @ q.astype(np.float32)
                # single precision errs by far less than this
                margin = 1e-5 * self.reach * float(np.sqrt((q * q).sum()))
                at = at[~(score < np.partition(score, len(at) - k)[len(at) - k] - margin)]
            score = (self.x[at] * q).sum(axis=1)  # the same for equal vectors, wherever they lie
            best = np.lexsort((ids[at], -score))[:k]
            yield np.full(len(best), own), ids[at[best]], score[best]


def _search(batches, k: int, share: float, trees: int, bits: int):
    import numpy as np
    import pyarrow as pa

    for batch in batches:
        for i in range(batch.num_rows):
            ids, x, query_ids, queries = (np.frombuffer(batch.column(c)[i].as_buffer(), dtype=d) for c, d in ((0, np.int64), (1, np.float64), (2, np.int64), (3, np.float64)))
            forest = Forest(x.reshape(len(ids), -1), trees, bits)
            found = list(forest.search(queries.reshape(len(query_ids), -1), query_ids, ids, k, share))
            if found:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*found, strict=True)], names=["query_id", "vec_id", "score"])


def nearest(rows: DataFrame, is_query: Column, k: int, share: float = SHARE, trees: int = TREES, bits: int = BITS, id_column: str = "vec_id", vector_column: str = "embedding") -> DataFrame:
    """query_id, rank, vec_id and score of the ``k`` nearest found for each row that ``is_query`` (of vec_id) picks."""
    rows = rows.select(F.col(id_column).cast("long").alias("vec_id"), F.col(vector_column).cast("array<double>").alias("embedding")).where(F.col("vec_id").isNotNull() & usable(F.col("embedding")))
    sizes = rows.groupBy(F.size("embedding").alias("length")).agg(F.count(F.lit(1)).alias("rows"), F.count(F.when(is_query, 1)).alias("queries")).collect()
    most = max(sizes, key=lambda r: (r["rows"], r["length"]), default=None)
    schema = "query_id long, vec_id long, score double"
    if most is None or not most["queries"]:
        merged = rows.sparkSession.createDataFrame([], schema)
    else:
        rows = rows.where(F.size("embedding") == most["length"])
        pack = common.on_workers(__name__, "_pack")
        packed = "block long, ids binary, vectors binary"
        n_queries = -(-most["queries"] // BLOCK_QUERIES)
        row_blocks = rows.repartition(-(-most["rows"] // BLOCK_ROWS)).mapInArrow(pack, packed)
        query_blocks = common.cut(rows.where(is_query).dropDuplicates(["vec_id", "embedding"]).repartition(n_queries).mapInArrow(pack, packed))
        meets = row_blocks.select("ids", "vectors", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n_queries - 1).cast("long"))).alias("block"))
        pairs = meets.join(query_blocks.select("block", F.col("ids").alias("query_ids"), F.col("vectors").alias("queries")), "block")
        run = common.on_workers(__name__, "_search", k=k, share=share, trees=trees, bits=bits)
        merged = pairs.select("ids", "vectors", "query_ids", "queries").mapInArrow(run, schema)
    # repeated query rows were searched once: else each of their neighbours would come as often
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return merged.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op5_hash_forest(spark, sf_dir: str) -> DataFrame:
    return nearest(common.table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0, 20)
