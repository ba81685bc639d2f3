"""Vectors (id long, vec array<double>) out of the given tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def from_embeddings(df: DataFrame) -> DataFrame:
    return df.select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("vec"))


def drop_incomplete(df: DataFrame) -> DataFrame:
    """Rows whose vector is there and has neither null nor NaN."""
    return df.where(F.col("vec").isNotNull() & (F.size("vec") > 0) & F.forall("vec", lambda x: x.isNotNull() & ~F.isnan(x)))


def words(text: Column) -> Column:
    return F.filter(F.split(F.lower(text), r"[^\p{L}\p{N}]+"), lambda x: x != "")


def bucket(word: Column, dim: int) -> Column:
    """Bucket of a word, the same in any SQL engine with md5."""
    return F.pmod(F.conv(F.substring(F.md5(word), 1, 8), 16, 10).cast("long"), F.lit(dim)).cast("int")


def hashed_counts(df: DataFrame, id_col: str, text_col: str, dim: int) -> DataFrame:
    """(id, bucket, n): word counts by hash bucket."""
    each = df.select(F.col(id_col).alias("id"), F.explode(words(F.col(text_col))).alias("word"))
    return each.groupBy("id", bucket(F.col("word"), dim).alias("bucket")).agg(F.count("*").alias("n"))


def dense(counts: DataFrame, dim: int) -> DataFrame:
    """Dense vectors from (id, bucket, n)."""
    filled = F.transform(F.sequence(F.lit(0), F.lit(dim - 1)), lambda i: F.coalesce(F.element_at("counts", i), F.lit(0.0)))
    maps = counts.groupBy("id").agg(F.map_from_entries(F.collect_list(F.struct("bucket", F.col("n").cast("double")))).alias("counts"))
    return maps.select("id", filled.alias("vec"))


#: Bytes of dense vectors in a batch.
AT_ONCE = 1 << 23


def hashed_text(df: DataFrame, id_col: str, text_col: str, dim: int = 512) -> DataFrame:
    """Counts of words in dim buckets; texts without words have no row. Words are counted where their text is, and each of
    a task's different words is hashed once; rows of one id are added up."""

    def count(arrow):
        import hashlib

        import numpy as np
        import pyarrow as pa
        import pyarrow.compute as pc

        known: dict[bytes, int] = {}
        for whole in arrow:
            # rows without words go here: a filter would split the texts twice
            batch = whole.filter(pc.fill_null(pc.greater(pc.list_value_length(whole.column(1)), 0), False))
            lists = batch.column(1)
            words = lists.flatten().dictionary_encode()
            each = words.dictionary.cast(pa.binary()).to_pylist()
            if len(known) > MOST_WORDS:
                known.clear()
            for word in each:
                if word not in known:
                    known[word] = int(hashlib.md5(word).hexdigest()[:8], 16)
            at = (np.array([known[w] for w in each], np.int64) % dim)[words.indices.to_numpy()] if each else np.zeros(0, np.int64)
            key, n = np.unique(np.repeat(np.arange(batch.num_rows), np.diff(lists.offsets.to_numpy())) * dim + at, return_counts=True)
            ends = pa.array(np.searchsorted(key, np.arange(batch.num_rows + 1) * dim).astype(np.int32))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(ends, pa.array((key % dim).astype(np.int32))), pa.ListArray.from_arrays(ends, pa.array(n.astype(np.int64)))], names=["id", "bucket", "n"])

    def spread(arrow):
        import numpy as np
        import pyarrow as pa

        step = max(1, AT_ONCE // (8 * dim))
        for whole in arrow:
            for start in range(0, whole.num_rows, step):
                batch = whole.slice(start, step)
                rows, x = batch.num_rows, np.zeros((batch.num_rows, dim))
                parts = batch.column(1).flatten()  # a list of counts for each row of an id
                owner = np.repeat(np.arange(rows), np.diff(batch.column(1).offsets.to_numpy()))
                bucket, n = parts.field(0), parts.field(1)
                np.add.at(x, (np.repeat(owner, np.diff(bucket.offsets.to_numpy())), bucket.flatten().to_numpy()), n.flatten().to_numpy())
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array(np.arange(0, x.size + 1, dim), pa.int32()), pa.array(x.ravel()))], names=["id", "vec"])

    each = df.select(F.col(id_col).alias("id"), words(F.col(text_col)).alias("words"))
    kind = each.schema["id"].dataType.simpleString()
    counts = each.mapInArrow(count, f"id {kind}, bucket array<int>, n array<long>")
    lists = counts.groupBy("id").agg(F.collect_list(F.struct("bucket", "n")).alias("counts"))
    return lists.mapInArrow(spread, f"id {kind}, vec array<double>")


#: Words that a task remembers the hash of.
MOST_WORDS = 1 << 20


def top_variance_dims(df: DataFrame, keep: int) -> list[int]:
    """The dimensions of largest variance, in ascending order; ties to the first. Each task gives its numbers, means and
    squares by dimension; nulls are left out."""

    def moments(arrow):
        import numpy as np
        import pyarrow as pa

        n, mean, square = np.zeros(0), np.zeros(0), np.zeros(0)
        for whole in arrow:
            for start in range(0, whole.num_rows, 1_024):
                lists = whole.column(0).slice(start, 1_024)
                sizes = np.diff(lists.offsets.to_numpy()) if lists.null_count == 0 else np.array([len(v) if v.is_valid else 0 for v in lists])
                flat, width = lists.flatten(), int(sizes.max(initial=0))
                x, there = np.zeros((len(sizes), width)), np.zeros((len(sizes), width), bool)
                inside = np.arange(width) < sizes[:, None]
                x[inside], there[inside] = flat.fill_null(0.0).to_numpy(zero_copy_only=False), flat.is_valid().to_numpy(zero_copy_only=False)
                more = max(width, len(n))
                wide = lambda a: np.pad(a, (0, more - len(a)))  # noqa: B023, E731
                own = there.sum(0).astype(float)
                middle = x.sum(0) / np.maximum(1, own)
                spread = (np.where(there, x - middle, 0.0) ** 2).sum(0)
                n, mean, square = joined_moments((wide(n), wide(mean), wide(square)), (wide(own), wide(middle), wide(spread)))
        yield pa.RecordBatch.from_arrays([pa.array([a.tolist()], pa.list_(pa.float64())) for a in (n, mean, square)], names=["n", "mean", "square"])

    import numpy as np

    n, mean, square = np.zeros(0), np.zeros(0), np.zeros(0)
    for row in df.select(F.col("vec").cast("array<double>")).mapInArrow(moments, "n array<double>, mean array<double>, square array<double>").toLocalIterator():  # three numbers a task and dimension
        parts = [np.array(a, float) for a in row]
        more = max(len(n), len(parts[0]))
        wide = lambda a: np.pad(a, (0, more - len(a)))  # noqa: B023, E731
        n, mean, square = joined_moments((wide(n), wide(mean), wide(square)), tuple(map(wide, parts)))
    v = [round(s / (m - 1), 9) if m > 1 else -1.0 for s, m in zip(square.tolist(), n.tolist(), strict=True)]
    order = sorted((j for j, m in enumerate(n) if m), key=lambda j: (0 if v[j] != v[j] else 1, -v[j] if v[j] == v[j] else 0, j))
    return sorted(order[:keep])


def joined_moments(a: tuple, b: tuple) -> tuple:
    """Numbers, means and sums of squares about the mean of two sets together."""
    n = a[0] + b[0]
    d, share = b[1] - a[1], b[0] / (n + (n == 0))
    return n, a[1] + d * share, a[2] + b[2] + d * d * a[0] * share


def top_variance(df: DataFrame, keep: int) -> tuple[DataFrame, list[int]]:
    dims = top_variance_dims(df, keep)
    return df.select("id", F.array(*[F.get("vec", F.lit(j)) for j in dims]).alias("vec")), dims


def numeric_features(df: DataFrame, id_col: str, columns: list[Column | str]) -> DataFrame:
    """Standardised features; rows with a null in one are left out."""
    named = [F.col(c) if isinstance(c, str) else c for c in columns]
    rows = df.select(F.col(id_col).alias("id"), *[c.cast("double").alias(f"x{i}") for i, c in enumerate(named)]).dropna()
    k = len(named)
    stats = rows.agg(*[F.avg(f"x{i}").alias(f"a{i}") for i in range(k)], *[F.stddev_pop(f"x{i}").alias(f"s{i}") for i in range(k)])
    scaled = [(F.col(f"x{i}") - F.col(f"a{i}")) / F.when(F.col(f"s{i}") > 0, F.col(f"s{i}")).otherwise(1.0) for i in range(k)]
    return rows.crossJoin(F.broadcast(stats)).select("id", F.array(*scaled).alias("vec"))  # one row of statistics


def integerize(df: DataFrame, top: int) -> DataFrame:
    """Scaled to whole numbers from 0 to top, over all dimensions together."""
    ends = df.agg(F.min(F.array_min("vec")).alias("lo"), F.max(F.array_max("vec")).alias("hi"))
    out = F.transform("vec", lambda x: F.round((x - F.col("lo")) / F.when(F.col("hi") > F.col("lo"), F.col("hi") - F.col("lo")).otherwise(1.0) * top))
    return df.crossJoin(F.broadcast(ends)).select("id", out.alias("vec"))


EVENT_TYPES = ["view", "signup", "error", "click", "purchase"]


def event_profile(events: DataFrame, window: Column) -> DataFrame:
    """Per user and window, counts and mean values of the event types; (user_id, window, vec)."""
    n = [F.count_if(F.col("event_type") == t).cast("double") for t in EVENT_TYPES]
    mean = [F.coalesce(F.avg(F.when(F.col("event_type") == t, F.col("value"))), F.lit(0.0)) for t in EVENT_TYPES]
    return events.groupBy("user_id", window.alias("window")).agg(F.array(*n, *mean).alias("vec"))


def estimate_base_radius(df: DataFrame, quantile: float = 0.05, sample: int = 1_000) -> float:
    """A low quantile of nearest-neighbour distances within a bounded sample."""
    import numpy as np

    x = np.array([r["vec"] for r in df.orderBy(F.xxhash64("id")).limit(sample).collect()])
    if len(x) < 2:
        return 1.0
    d = np.maximum(0, (x * x).sum(1)[:, None] + (x * x).sum(1)[None] - 2 * x @ x.T)
    np.fill_diagonal(d, np.inf)
    near = np.sqrt(d.min(1))
    near = near[near > 0]
    return float(np.quantile(near, quantile)) if len(near) else 1.0
