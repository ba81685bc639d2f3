"""Near-duplicate vectors: an inverted multi-index visited in order of distance, then exact cosines.

Unit vectors are cut in two halves. Each half has a codebook of its own (k-means on a bounded sample),
so cells are pairs of centroids. Equal vectors of a label are one class. A class is stored in the cell
of its halves' nearest centroids, and visits cells in ascending order of the least distance at which
they may hold anything: for a half, the distance from the border between its own centroid and the
other; squares of both halves add up (multi-sequence traversal, in batches). With target_recall = 1 it
visits up to the distance that the cosine allows, which misses nothing; below 1 the visits end where
that share of sampled neighbours at exactly that cosine has been met. Pairs are met from one side only.
Within a cell, points and visitors are compared by double-precision cosines in blocks; what leaves a
block is one row a vector (number of links, one link to each group of linked ones), never all pairs.

Vectors that are null, zero or hold null or non-finite components, and those with a null label or id,
link with nothing. Repeated rows are copies and link with one another. Empty tables give empty results.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, materialise, meet_few
from .components import components

#: Rows that the codebooks are fitted on, at most.
SAMPLE = 20_000
#: Classes wanted in a cell on average, for a label with a tenth of all.
CELL = 64
#: Classes of a cell in one block.
BLOCK = 1_024


def valid(vector) -> F.Column:
    """Whether a vector takes part: no null or non-finite component, not zero."""
    bad = F.exists(vector, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    some = F.exists(vector, lambda x: x != 0)
    return F.coalesce(~bad & some, F.lit(False))


def unit(batch):
    """Rows of a float array column as unit vectors."""
    import numpy as np

    flat = batch.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    x = flat.reshape(len(batch), -1)
    x = x / np.abs(x).max(1, keepdims=True)  # no overflow in squares
    return x / np.sqrt((x * x).sum(1, keepdims=True))


def kmeans(x, k: int, rounds: int = 12):
    import numpy as np

    rng = np.random.default_rng(7)
    centres = x[rng.permutation(len(x))[:k]].copy()
    for _ in range(rounds):
        near = ((centres * centres).sum(1)[None] - 2 * x @ centres.T).argmin(1)
        sums = np.zeros_like(centres)
        np.add.at(sums, near, x)
        n = np.bincount(near, minlength=len(centres))
        centres[n > 0] = sums[n > 0] / n[n > 0, None]
    return np.unique(centres, axis=0)


def least_distances(half, centres):
    """Nearest centroid of each row, and the least squared distance from which other cells can be entered."""
    import numpy as np

    d = (half * half).sum(1)[:, None] + (centres * centres).sum(1)[None] - 2 * half @ centres.T
    own = d.argmin(1)
    gap = np.sqrt(((centres[own][:, None] - centres[None]) ** 2).sum(2))
    over = np.maximum(0.0, d - d[np.arange(len(d)), own][:, None])
    border = np.divide(over, 2 * gap, out=np.zeros_like(over), where=gap > 0)
    return own, border * border


def reach(cosine: float, target_recall: float, sample, books) -> float:
    """Squared distance up to which cells are visited."""
    import numpy as np

    whole = (2 - 2 * cosine) * (1 + 1e-9) + 1e-12
    if target_recall >= 1:
        return whole
    rng = np.random.default_rng(11)
    noise = rng.standard_normal(sample.shape)
    noise -= (noise * sample).sum(1, keepdims=True) * sample
    noise /= np.linalg.norm(noise, axis=1, keepdims=True)
    other = cosine * sample + np.sqrt(1 - cosine * cosine) * noise
    cut = sample.shape[1] // 2
    needed = 0.0
    for book, part in zip(books, (slice(0, cut), slice(cut, None)), strict=True):
        _, least = least_distances(sample[:, part], book)
        theirs, _ = least_distances(other[:, part], book)
        needed = needed + least[np.arange(len(sample)), theirs]
    return float(min(whole, np.quantile(needed, target_recall) + 1e-12))


def near_duplicates(rows: DataFrame, cosine: float = 0.98, target_recall: float = 1.0, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label") -> DataFrame:
    """(id_col, n_links, component_id, kept) for each row."""
    spark = rows.sparkSession
    all_rows = rows.select(F.col(id_col).cast("long").alias("id"), F.col(label_col).cast("string").alias("label"), F.col(vector_col).cast("array<double>").alias("v"))
    usable = all_rows.where(valid(F.col("v")) & F.col("label").isNotNull() & F.col("id").isNotNull())
    classes = usable.groupBy("label", "v").agg(F.min("id").alias("id"), F.count("*").alias("copies"))
    # vectors of another length than most have no cosine with them; they meet only their own kind
    classes = materialise(classes.withColumn("dims", F.size("v")), "vector-classes")
    dims = [r["dims"] for r in classes.groupBy("dims").count().orderBy(F.desc("count")).limit(1).collect()]
    if not dims:
        return all_rows.select(F.col("id").alias(id_col), F.lit(0).cast("long").alias("n_links"), F.col("id").alias("component_id"), F.lit(True).alias("kept"))

    n = classes.count()
    fit = classes.where(F.col("dims") == dims[0]).orderBy(F.xxhash64("id")).limit(SAMPLE).select("v").toArrow()
    sample = unit(fit.column(0).combine_chunks())
    cut = dims[0] // 2
    k = int(max(2, min(128, (n / 10 / CELL) ** 0.5)))
    books = [kmeans(sample[:, :cut], k), kmeans(sample[:, cut:], k)]
    limit = reach(cosine, target_recall, sample, books)

    def visit(arrow):
        import numpy as np
        import pyarrow as pa

        for batch in arrow:
            for i in range(0, batch.num_rows, 512):
                part = batch.slice(i, 512)
                x = unit(part.column(3))
                own_1, least_1 = least_distances(x[:, :cut], books[0])
                own_2, least_2 = least_distances(x[:, cut:], books[1])
                cells = len(books[1])
                own = own_1 * cells + own_2
                # cells in ascending order of distance up to the limit; those before the own cell are met from there
                total = (least_1[:, :, None] + least_2[:, None, :]).reshape(len(x), -1)
                who, cell = np.nonzero((total <= limit) & (np.arange(total.shape[1])[None] >= own[:, None]))
                order = np.lexsort((total[who, cell], who))
                who, cell = who[order], cell[order]
                at = pa.array(who)
                yield pa.RecordBatch.from_arrays(
                    [part.column(0).take(at), part.column(1).take(at), part.column(2).take(at), pa.array(cell.astype(np.int64)), pa.array(cell == own[who]), pa.FixedSizeBinaryArray.from_buffers(pa.binary(8 * x.shape[1]), len(x), [None, pa.py_buffer(x.tobytes())]).take(at).cast(pa.binary())],
                    names=["label", "id", "copies", "cell", "home", "x"],
                )

    plain = classes.where(F.col("dims") == dims[0]).select("label", "id", "copies", "v")
    visits = materialise(plain.mapInArrow(visit, "label string, id long, copies long, cell long, home boolean, x binary"), "visits")
    # a full cell is dealt out: points in blocks, those who come in runs, each run to each block
    share = lambda n, most: F.ceil(n / most).cast("int")
    sizes = visits.groupBy("label", "cell").agg(share(F.count(F.when(F.col("home"), 1)), BLOCK).alias("blocks"), share(F.count("*"), 8 * BLOCK).alias("runs")).where("blocks > 0")
    dealt = meet_few(visits, materialise(sizes, "cell-sizes"), ["label", "cell"]).withColumn("block", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int")).withColumn("run", F.pmod(F.xxhash64("id"), F.col("runs")).cast("int"))
    points = dealt.where("home").withColumn("run", F.explode(F.sequence(F.lit(0), F.col("runs") - 1))).withColumn("point", F.lit(True))
    comers = dealt.withColumn("block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).withColumn("point", F.lit(False))
    met = points.unionByName(comers).select("label", "cell", "run", "block", "point", "home", "id", "copies", "x")

    def compare(frame):
        import numpy as np
        import pandas as pd

        point = frame["point"].to_numpy()
        p, c = frame[point], frame[~point]
        out: dict[str, list] = {"id": [], "links": [], "to": []}
        if len(p) and len(c):
            y = np.frombuffer(b"".join(p["x"]), np.float64).reshape(len(p), -1)
            pid, pw = p["id"].to_numpy(), p["copies"].to_numpy()
            root = np.arange(len(p))
            links_of_point = np.zeros(len(p), np.int64)
            for i in range(0, len(c), 1_024):
                part = c.iloc[i : i + 1_024]
                x = np.frombuffer(b"".join(part["x"]), np.float64).reshape(len(part), -1)
                cid, cw, home = part["id"].to_numpy(), part["copies"].to_numpy(), part["home"].to_numpy()
                # two points of a cell come to each other, so either counts its own side only
                close = (x @ y.T >= cosine) & (cid[:, None] != pid[None])
                own = close @ pw
                links_of_point += ((close & ~home[:, None]) * cw[:, None]).sum(0)
                for j in np.flatnonzero(close.any(1)):
                    near = np.flatnonzero(close[j])
                    low = root[near].min()
                    for r in np.unique(root[near]):
                        root[root == r] = low
                    out["id"].append(cid[j])
                    out["links"].append(own[j])
                    out["to"].append(pid[near[0]])
            for j in np.flatnonzero((links_of_point > 0) | (root != np.arange(len(p)))):
                out["id"].append(pid[j])
                out["links"].append(links_of_point[j])
                out["to"].append(pid[root[j]])
        return pd.DataFrame(out).astype("int64")

    found = materialise(met.groupBy("label", "cell", "run", "block").applyInPandas(compare, "id long, links long, to long"), "vector-links")
    discard(visits)
    odd = classes.where(F.col("dims") != dims[0]).select("label", "id", "copies", "v")
    if not odd.isEmpty():
        found = found.unionByName(brute(odd, cosine))
    groups = components(found.select(F.col("id").alias("a"), F.col("to").alias("b")).where("a <> b"))
    links = found.groupBy("id").agg(F.sum("links").alias("links"))
    per = classes.join(links, "id", "left").join(groups.withColumnRenamed("node", "id"), "id", "left")
    per = per.select(F.col("label").alias("c_label"), F.col("v").alias("c_v"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("component", "id").alias("c"))
    out = all_rows.join(per, (F.col("label") == F.col("c_label")) & (F.col("v") == F.col("c_v")) & F.col("id").isNotNull(), "left")
    component = F.coalesce("c", "id")
    return out.select(F.col("id").alias(id_col), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(F.col("id") == component, F.lit(True)).alias("kept"))


def brute(rows: DataFrame, cosine: float) -> DataFrame:
    """(id, links, to) among vectors of rare lengths: each length of a label is compared with itself by a join on both."""
    norm = lambda v: F.sqrt(F.aggregate(v, F.lit(0.0), lambda s, x: s + x * x))
    a = rows.select("label", F.size("v").alias("d"), F.col("id").alias("id"), F.transform("v", lambda x: x / norm(F.col("v"))).alias("x"))
    b = rows.select("label", F.size("v").alias("d"), F.col("id").alias("to"), F.col("copies"), F.transform("v", lambda x: x / norm(F.col("v"))).alias("y"))
    dot = F.aggregate(F.zip_with("x", "y", lambda p, q: p * q), F.lit(0.0), lambda s, x: s + x)
    near = a.join(b, ["label", "d"]).where((F.col("id") != F.col("to")) & (dot >= cosine))
    return near.select("id", F.col("copies").alias("links"), "to")
