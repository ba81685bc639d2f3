"""Nearest neighbours by inner product with additive quantisation and exact reranking.

Fitting (bounded sample): BOOKS codebooks of 256 full-dimensional entries, each k-means on what the ones
before leave over. Encoding (every row): beam search keeps the BEAM best partial sums book by book. A
vector is stored as BOOKS bytes, the squared norm of its reconstruction and the vector itself, in blocks
of about BLOCK rows. A query has a table of inner products with all entries; a candidate's score is the sum of
BOOKS look-ups (the inner product with the reconstruction; stored norms turn it into a distance where
that is asked for). Of every block, the best by score are reranked by exact double-precision inner
products: the same share of every block, at least LEAST_OF_K times k; the k best of all blocks win. Queries meet candidates block by block: both sides are
dealt out, nothing that grows with the data is broadcast.

Equal vectors are one class of which the k + 1 smallest ids are kept: others can't be among the k nearest
(ties go to smaller ids, and a query may itself be one of them). Vectors that are null, zero or hold null
or non-finite components, and rows without an id, take no part; repeated rows count once an id. Vectors of
another length than most have no inner product with them: they meet those of their own length, by an exact
join. Empty tables give empty results.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise
from .embedding_dedup import valid

BOOKS, BEAM = 16, 4
#: Rows that codebooks are fitted on, at most.
SAMPLE = 16_384
BLOCK = 16_384
#: Queries that one task takes at a time.
QUERIES = 4_096
#: Share of a block's candidates that are reranked exactly, and the least number as a multiple of k.
SHORTLIST, LEAST_OF_K = 0.04, 5


def centres_of(x, k: int, rounds: int, rng):
    import numpy as np

    centres = x[rng.permutation(len(x))[:k]].copy()
    for _ in range(rounds):
        near = ((centres * centres).sum(1)[None] - 2 * x @ centres.T).argmin(1)
        n = np.bincount(near, minlength=len(centres))
        sums = np.stack([np.bincount(near, x[:, j], len(centres)) for j in range(x.shape[1])], 1)
        centres[n > 0] = sums[n > 0] / n[n > 0, None]
    return centres.astype(np.float32)


def fit(x, books: int = BOOKS, rounds: int = 6):
    """Codebooks (books, 256, dims) for float32 rows."""
    import numpy as np

    rng = np.random.default_rng(3)
    left, out = x.astype(np.float32).copy(), []
    for _ in range(books):
        c = centres_of(left, min(256, len(left)), rounds, rng)
        c = np.concatenate([c, np.zeros((256 - len(c), x.shape[1]), np.float32)])
        out.append(c)
        left -= c[((c * c).sum(1)[None] - 2 * left @ c.T).argmin(1)]
    return np.stack(out)


def encode(x, books, beam: int = BEAM):
    """Codes (n, books) by beam search, and squared norms of the reconstructions."""
    import numpy as np

    n, d = x.shape
    codes = np.zeros((n, 1, len(books)), np.uint8)
    sums = np.zeros((n, 1, d), np.float32)
    for m, c in enumerate(books):
        left = x[:, None] - sums
        # squared error after adding each entry, up to the part that all share
        errors = (left * left).sum(2)[:, :, None] + (c * c).sum(1)[None, None] - 2 * left @ c.T
        flat = errors.reshape(n, -1)
        keep = min(beam, flat.shape[1])
        best = np.argpartition(flat, keep - 1, axis=1)[:, :keep] if keep < flat.shape[1] else np.tile(np.arange(keep), (n, 1))
        b, e = best // 256, best % 256
        rows = np.arange(n)[:, None]
        codes = codes[rows, b]
        codes[:, :, m] = e
        sums = sums[rows, b] + c[e]
    left = x[:, None] - sums
    top = (left * left).sum(2).argmin(1)
    rows = np.arange(n)
    final = sums[rows, top]
    return codes[rows, top], (final * final).sum(1)


def build(rows: DataFrame, k: int, id_col: str, vector_col: str, sample: int = SAMPLE) -> tuple[DataFrame, object, int, int, DataFrame] | None:
    """The index: one row a block (block, ids, copies' ids, codes, norms, vectors); its codebooks; the dimension; the number of blocks; classes of other dimensions."""
    import numpy as np

    usable = rows.select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).cast("array<double>").alias("v")).where(valid(F.col("v")) & F.col("id").isNotNull()).distinct()
    place = F.row_number().over(Window.partitionBy("v").orderBy("id"))
    kept = usable.withColumn("place", place).where(F.col("place") <= k + 1)
    classes = materialise(kept.groupBy("v").agg(F.sort_array(F.collect_list("id")).alias("ids")).withColumn("dims", F.size("v")), "ann-classes")
    most = classes.groupBy("dims").count().orderBy(F.desc("count"), "dims").limit(1).collect()
    if not most:
        return None
    dims = most[0]["dims"]
    odd = classes.where(F.col("dims") != dims)
    classes = classes.where(F.col("dims") == dims)
    fit_on = classes.orderBy(F.xxhash64("v")).limit(sample).select("v").toArrow().column(0).combine_chunks()
    books = fit(fit_on.flatten().to_numpy(zero_copy_only=False).reshape(len(fit_on), dims).astype(np.float32))
    blocks = max(1, -(-classes.count() // BLOCK))
    # more shares than blocks, so that encoding is dealt out finer than blocks are stored
    shares = classes.withColumn("share", F.pmod(F.xxhash64("v"), F.lit(blocks * 8)))

    def one(arrow):
        import pyarrow as pa

        for batch in arrow:
            for i in range(0, batch.num_rows, 512):
                part = batch.slice(i, 512)
                v = part.column(2).flatten().to_numpy(zero_copy_only=False).reshape(part.num_rows, dims)
                codes, norms = encode(v.astype(np.float32), books)
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), part.column(1), pa.array([x.tobytes() for x in codes], pa.binary()), pa.array(norms.astype(np.float32), pa.float32()), pa.array([x.tobytes() for x in v], pa.binary())],
                    names=["block", "ids", "code", "norm", "x"],
                )

    coded = shares.repartition("share").select((F.col("share") % blocks).alias("block"), "ids", "v").mapInArrow(one, "block long, ids array<long>, code binary, norm float, x binary")
    return materialise(coded, "ann-index"), books, dims, blocks, odd


def exact_of_odd(odd: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """(query_id, vec_id, score) among vectors of rare lengths: each length meets itself by a join on it."""
    inner = F.aggregate(F.zip_with("q", "v", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    asked = queries.select(F.col("id").alias("query_id"), F.col("v").alias("q"), F.size("v").alias("dims"))
    met = asked.join(odd, "dims").select("query_id", F.explode("ids").alias("vec_id"), inner.alias("score"))
    return met.where("query_id <> vec_id")


def search(rows: DataFrame, queries: DataFrame, k: int = 20, shortlist: float = SHORTLIST, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """(query_id, rank, vec_id, score) of each query's k nearest rows but itself; queries: rows of the same columns."""
    spark = rows.sparkSession
    index = build(rows, k, id_col, vector_col)
    if index is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    coded, books, dims, blocks, odd = index
    every = queries.select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).cast("array<double>").alias("v")).where(valid(F.col("v")) & F.col("id").isNotNull()).distinct()
    every = materialise(every, "ann-queries")
    asked = every.where(F.size("v") == dims)
    runs = max(1, -(-asked.count() // QUERIES))
    numbers = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long")))
    # each run of queries meets each block of candidates
    asks = asked.withColumn("run", F.pmod(F.xxhash64("id"), F.lit(runs))).withColumn("block", numbers(blocks)).select("block", "run", "id", "v")
    held = coded.withColumn("run", numbers(runs))

    def compare(key, left, right):
        import numpy as np
        import pandas as pd

        if not len(left) or not len(right):
            return pd.DataFrame({"query_id": [], "vec_id": [], "score": []}).astype({"query_id": "int64", "vec_id": "int64"})
        q = np.stack(left["v"].to_numpy())
        qid = left["id"].to_numpy()
        codes = np.frombuffer(b"".join(right["code"]), np.uint8).reshape(len(right), -1)
        x = np.frombuffer(b"".join(right["x"]), np.float64).reshape(len(right), -1)
        ids = right["ids"].to_numpy()
        columns = [np.ascontiguousarray(codes[:, m]) for m in range(codes.shape[1])]
        most = min(len(x), max(LEAST_OF_K * k, int(np.ceil(shortlist * len(x)))))
        out_q, out_v, out_s = [], [], []
        for i in range(0, len(q), 64):
            part = q[i : i + 64]
            tables = np.einsum("qd,mkd->mqk", part.astype(np.float32), books)
            scores = np.zeros((len(part), len(x)), np.float32)
            for m, column in enumerate(columns):
                scores += tables[m].take(column, axis=1)
            best = np.argpartition(-scores, most - 1, axis=1)[:, :most] if most < len(x) else np.tile(np.arange(len(x)), (len(part), 1))
            exact = np.zeros(best.shape)
            for d in range(part.shape[1]):  # sums in the order of the components
                exact += part[:, d, None] * x[:, d][best]
            for j in range(len(part)):
                own = qid[i + j]
                order = np.argsort(-exact[j], kind="stable")
                # classes with the score of the last one wanted may win by their ids
                last = exact[j][order[min(k, len(order) - 1)]]
                found = [(-exact[j][c], v) for c in order[exact[j][order] >= last] for v in ids[best[j, c]] if v != own]
                for s, v in sorted(found)[:k]:
                    out_q.append(own)
                    out_v.append(v)
                    out_s.append(-s)
        return pd.DataFrame({"query_id": np.asarray(out_q, np.int64), "vec_id": np.asarray(out_v, np.int64), "score": np.asarray(out_s, np.float64)})

    met = asks.groupBy("block", "run").cogroup(held.groupBy("block", "run")).applyInPandas(compare, "query_id long, vec_id long, score double")
    met = met.unionByName(exact_of_odd(odd, every.where(F.size("v") != dims), k))
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return met.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
