"""Quality classifier: evidence of the text, and hierarchical empirical Bayes over site and path.

Evidence: a logistic regression on byte shares and a few counts of the whole text, fitted on a bounded
sample of labelled documents. Sites: every document counts in its path with its label where it has one,
else with its probability by the text alone. A path's rate is shrunk toward its site's rate, a site's
toward the rate of all; the strengths of both priors follow from how much rates vary between sites, and
between the paths of a site, beyond what counts of that size vary by chance (method of moments). Sparse
sites therefore have the rate of all. Where documents have addresses, site_and_path() gives host and first
directory; without, any two columns that nest will do (source and language). A document's posterior log odds are its text's log likelihood ratio
plus the log odds of its path's rate, in which the document itself is left out.

Null or empty texts have evidence as any other (all counts 0); a null site or path is a site or path of
its own. Repeated rows are documents; repeated labels of an id count once, the best. Without labels of
both kinds the evidence is 0 and everything rests on the prior 1/2.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import discard, materialise

#: Labelled documents that the regression is fitted on, about, at most.
FIT_ROWS = 10_000
#: Strengths of priors are kept in this range.
STRENGTH = (2.0, 2_000.0)
EXTRA = 7


def features(text: str | None):
    """Shares of the 256 byte values; length, words, lines and their repetition."""
    import numpy as np

    data = np.frombuffer((text or "").encode("utf-8", "surrogatepass"), np.uint8)
    n = max(1, len(data))
    shares = np.sqrt(np.bincount(data, minlength=256) / n)
    words = (text or "").split()
    lines = [x for x in (text or "").split("\n") if x]
    w, k = max(1, len(words)), max(1, len(lines))
    more = [np.log1p(len(data)) / 10, np.log1p(len(words)) / 10, len(data) / w / 20, len(set(words)) / w, len(set(lines)) / k, np.log1p(w / k) / 5, 1.0]
    return np.concatenate([shares, more])


def fit(x, y, ridge: float = 1e-3, rounds: int = 12):
    """Weights of a logistic regression (Newton steps)."""
    import numpy as np

    b = np.zeros(x.shape[1])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ b, -30, 30)))
        w = np.maximum(p * (1 - p), 1e-6)
        h = (x * w[:, None]).T @ x + ridge * len(x) * np.eye(len(b)) / 10
        b = b + np.linalg.solve(h, x.T @ (y - p) - ridge * len(x) * b / 10)
    return b


def train(docs: DataFrame, labels: DataFrame, id_col: str, text_col: str, label_col: str, fit_rows: int) -> tuple[list[float] | None, float]:
    """Weights and the share of good documents in the sample; weights are None if one kind is missing."""
    import numpy as np

    n = labels.count()
    u = F.shiftrightunsigned(F.xxhash64(F.col(id_col), F.lit("quality")), 11).cast("double") / float(1 << 53)
    sample = labels.where(u < fit_rows / max(1, n)).select(F.col(id_col).cast("long").alias("l_id"), F.col(label_col).cast("double").alias("y"))
    # labels hold an id once; the share above is exact in the mean, so the sample is about fit_rows
    texts = docs.select(F.col(id_col).cast("long").alias("d_id"), F.col(text_col).alias("t"))
    rows = texts.join(F.broadcast(sample), F.col("d_id") == F.col("l_id"))
    # a repeated id gives one row, so that what comes to the driver is bounded by the sample
    rows = rows.groupBy("l_id").agg(F.first("y").alias("y"), F.min("t").alias("t")).select("y", "t")

    def one(arrow):
        import pyarrow as pa

        for batch in arrow:
            x = [features(t).astype(np.float32).tobytes() for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(x, pa.binary())], names=["y", "x"])

    got = rows.mapInArrow(one, "y double, x binary").toArrow()
    y = got.column(0).to_numpy()
    if not len(y) or y.min() == y.max():
        return None, 0.5
    x = np.frombuffer(b"".join(got.column(1).to_pylist()), np.float32).reshape(len(y), -1).astype(np.float64)
    return fit(x, y).tolist(), float(y.mean())


def evidence(docs: DataFrame, weights: list[float] | None, keep: list[str], text_col: str) -> DataFrame:
    """keep and `logit`, the regression's log odds."""

    def one(arrow):
        import numpy as np
        import pyarrow as pa

        b = np.asarray(weights if weights is not None else [0.0] * (256 + EXTRA))
        for batch in arrow:
            for i in range(0, batch.num_rows, 1_000):
                part = batch.slice(i, 1_000)
                x = np.stack([features(t) for t in part.column(len(keep)).to_pylist()])
                logit = np.clip(x @ b, -30, 30)
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in range(len(keep))), pa.array(logit)], names=[*keep, "logit"])

    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.select(*keep).schema)
    return docs.select(*keep, F.col(text_col).alias("__text")).mapInArrow(one, f"{kinds}, logit double")


def strength(rate, n, centre):
    """Prior strength by moments from groups with `rate` of `n`, around `centre`; one value over all rows."""
    weight = n - 1
    spread = F.sum(weight * (rate - centre) * (rate - centre))
    chance = F.sum(weight * centre * (1 - centre) / n)
    total = F.sum(weight * centre * (1 - centre))
    between = (spread - chance) / F.when(total > 0, total)  # share of variance that lies between groups
    raw = (1 - between) / F.when(between > 0, between)
    return F.greatest(F.lit(STRENGTH[0]), F.least(F.lit(STRENGTH[1]), F.coalesce(raw, F.lit(STRENGTH[1]))))


def site_and_path(url: Column) -> tuple[Column, Column]:
    """Host and path of an address: the host without user, port, a leading www and a final dot, in lower case; the path's
    first directory, "/" where there is none. Both are null for a null address or one without a host."""
    rest = F.regexp_replace(F.trim(url), r"^[A-Za-z][A-Za-z0-9+.\-]*://|^//", "")
    authority = F.regexp_extract(rest, r"^([^/?#]*)", 1)
    host = F.regexp_replace(F.lower(F.regexp_replace(authority, r"^.*@|:[0-9]*$", "")), r"^www\.|\.$", "")
    found = F.when(host != "", host)
    first = F.regexp_extract(rest, r"^[^/?#]*(/[^/?#]+/)", 1)
    return found, F.when(found.isNotNull(), F.when(first != "", first).otherwise("/"))


def classify(docs: DataFrame, labels: DataFrame, train_on=None, id_col: str = "doc_id", text_col: str = "text", site_col: str = "source", path_col: str = "lang", label_col: str = "quality", fit_rows: int = FIT_ROWS) -> DataFrame:
    """(id_col, evidence, site_rate, path_rate, posterior) for each row.

    train_on: condition on the id under which labels may be learned from (default all)."""
    known = labels.where(F.col(label_col).isNotNull()).groupBy(id_col).agg(F.max(label_col).alias(label_col))
    if train_on is not None:
        known = known.where(train_on)
    known = materialise(known, "quality-labels")
    weights, base = train(docs, known, id_col, text_col, label_col, fit_rows)
    rows = docs.select(F.col(id_col), F.col(site_col).cast("string").alias("site"), F.col(path_col).cast("string").alias("path"), F.col(text_col).alias("text"))
    scored = evidence(rows, weights, [id_col, "site", "path"], "text")
    scored = scored.join(known.select(F.col(id_col).alias("l_id"), F.col(label_col).alias("l")), F.col(id_col) == F.col("l_id"), "left")
    p = 1 / (1 + F.exp(-F.col("logit")))
    scored = materialise(scored.select(id_col, "site", "path", "logit", F.coalesce(F.col("l").cast("double"), p).alias("vote")), "quality-scored")
    discard(known)

    by_path = materialise(scored.groupBy("site", "path").agg(F.sum("vote").alias("s"), F.count("*").alias("n")), "quality-paths")
    by_site = by_path.groupBy("site").agg(F.sum("s").alias("s"), F.sum("n").alias("n"))
    whole = by_site.agg(((F.sum("s") + 1) / (F.sum("n") + 2)).alias("rate"))
    sites = by_site.crossJoin(F.broadcast(whole))  # one row
    k1 = sites.agg(strength(F.col("s") / F.col("n"), F.col("n"), F.col("rate")).alias("k1"))
    sites = sites.crossJoin(F.broadcast(k1)).select(F.col("site").alias("h_site"), F.col("s").alias("h_s"), F.col("n").alias("h_n"), "rate", "k1")
    paths = by_path.join(sites, F.col("site").eqNullSafe(F.col("h_site"))).withColumn("site_rate", (F.col("k1") * F.col("rate") + F.col("h_s")) / (F.col("k1") + F.col("h_n")))
    k2 = paths.agg(strength(F.col("s") / F.col("n"), F.col("n"), F.col("site_rate")).alias("k2"))
    paths = paths.crossJoin(F.broadcast(k2)).withColumnsRenamed({"site": "p_site", "path": "p_path"}).drop("h_site")

    out = scored.join(paths, F.col("site").eqNullSafe(F.col("p_site")) & F.col("path").eqNullSafe(F.col("p_path")), "left")
    v = F.col("vote")
    site_rate = (F.col("k1") * F.col("rate") + F.col("h_s") - v) / (F.col("k1") + F.col("h_n") - 1)
    path_rate = (F.col("k2") * site_rate + F.col("s") - v) / (F.col("k2") + F.col("n") - 1)
    path_rate = F.least(F.greatest(path_rate, F.lit(1e-6)), F.lit(1 - 1e-6))
    base = min(max(base, 1e-6), 1 - 1e-6)
    ratio = F.col("logit") - F.log(F.lit(base / (1 - base)))
    posterior = 1 / (1 + F.exp(-(ratio + F.log(path_rate / (1 - path_rate)))))
    return out.select(id_col, ratio.alias("evidence"), site_rate.alias("site_rate"), path_rate.alias("path_rate"), posterior.alias("posterior"))
