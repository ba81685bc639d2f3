"""Language identification by rank-order profiles.

A text's profile is the list of its TOP most frequent letter n-grams (1 to LONGEST letters, word borders
count as a letter at either end), most frequent first, ties in the order of the n-grams' hashes. A
language's profile is that of a bounded sample of its texts together; of more than MOST_LANGUAGES distinct
values of the language column (a dirty column) those with the most texts are learned. A text gets the language with the
smallest sum, over its own profile, of the distances between an n-gram's two ranks, TOP for n-grams that
the language lacks; ties go to the first language in order. The score is 1 - distance / largest distance.

Whole texts are counted. Null texts and texts without a letter are `und` with score 0, as are all texts
where nothing could be learned. Repeated rows, empty tables and other columns make no difference.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .tokens import relieve

UNKNOWN = "und"
TOP = 300
LONGEST = 4
#: Texts a language's profile is learned from, about, at most.
SAMPLE = 1_000
#: Languages that are learned, at most: those with the most texts; their profiles are held in memory (some 10 KB each).
MOST_LANGUAGES = 2_000
#: Letters worked on at a time.
PART = 500_000


def letter_codes(text: str):
    """Code points of the lower-case letters, runs of anything else as one 0; starts and ends with 0."""
    import numpy as np

    codes = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    high = codes >= 0x250
    is_letter = ((codes >= 97) & (codes <= 122)) | ((codes >= 0xC0) & (codes != 0xD7) & (codes != 0xF7) & ~high) | (codes == 0xAA) | (codes == 0xB5) | (codes == 0xBA)
    if high.any():
        kinds, where = np.unique(codes[high], return_inverse=True)
        is_letter[high] = np.asarray([chr(c).isalpha() for c in kinds.tolist()])[where]
    codes = np.where(is_letter, codes, 0)
    codes = np.concatenate([np.zeros(1, np.uint32), codes, np.zeros(1, np.uint32)])
    return codes[np.append(True, (codes[1:] != 0) | (codes[:-1] != 0))]


def grams(codes):
    """64-bit hashes of all n-grams without a border inside."""
    import numpy as np

    c = codes.astype(np.uint64)
    letter = codes != 0
    step = np.uint64(0x9E3779B97F4A7C15)
    spread = (c + np.uint64(1)) * np.uint64(0xD1B54A32D192ED03)
    out = [spread[letter]]
    run, inner = spread, np.ones(len(c), bool)
    for n in range(2, LONGEST + 1):
        run = run[:-1] * step + spread[n - 1 :]
        inner = np.ones(len(run), bool) if n == 2 else inner[: len(run)] & letter[n - 2 : n - 2 + len(run)]
        out.append(run[inner] ^ np.uint64(n))
    return np.concatenate(out)


def counted(text: str):
    """Distinct n-grams in the order of their hashes, and their counts; long texts piece by piece."""
    import numpy as np

    codes = letter_codes(text)
    if len(codes) <= PART:
        return np.unique(grams(codes), return_counts=True)
    borders = np.flatnonzero(codes == 0)
    all_keys, all_counts, at = [], [], 0
    while at < len(codes) - 1:
        i = np.searchsorted(borders, at + PART, "right") - 1
        end = int(borders[i]) if borders[i] > at else int(borders[i + 1])  # a word longer than a piece stays whole
        keys, counts = np.unique(grams(codes[at : end + 1]), return_counts=True)
        all_keys.append(keys)
        all_counts.append(counts)
        at = end
    keys, where = np.unique(np.concatenate(all_keys), return_inverse=True)
    return keys, np.bincount(where, np.concatenate(all_counts)).astype(np.int64)


def profile(keys, counts):
    """The TOP most frequent n-grams, by rank."""
    import numpy as np

    if len(keys) > TOP:
        some = np.flatnonzero(counts >= np.partition(counts, -TOP)[-TOP])
        keys, counts = keys[some], counts[some]
    return keys[np.argsort(-counts, kind="stable")][:TOP]


def learn(texts: DataFrame, id_col: str, text_col: str, lang_col: str, sample: int = SAMPLE) -> dict[str, list[int]]:
    """Profiles by language from rows with a language; sample: texts a language, about."""
    rows = texts.select(F.col(id_col).alias("i"), F.col(lang_col).alias("lang"), F.col(text_col).alias("text")).where("lang IS NOT NULL AND text IS NOT NULL")
    known = rows.groupBy("lang").count().orderBy(F.desc("count"), "lang").limit(MOST_LANGUAGES).collect()
    if not known:
        return {}
    shares = texts.sparkSession.createDataFrame([(r["lang"], sample / r["count"]) for r in known], "lang string, share double")
    u = F.shiftrightunsigned(F.xxhash64("i", F.lit("language")), 11).cast("double") / float(1 << 53)
    picked = rows.join(F.broadcast(shares), "lang").where(u < F.col("share")).select("lang", "text")  # MOST_LANGUAGES rows

    def count(arrow):
        import numpy as np
        import pyarrow as pa

        relieve()
        held: dict[str, list] = {}
        for batch in arrow:
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                held.setdefault(lang, []).append(counted(text))
        for lang, found in held.items():
            keys, where = np.unique(np.concatenate([k for k, _ in found]), return_inverse=True)
            counts = np.bincount(where, np.concatenate([c for _, c in found])).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(keys), pa.string()), pa.array(keys.astype(np.int64)), pa.array(counts)], names=["lang", "gram", "n"])

    from pyspark.sql import Window

    sums = picked.repartition(8).mapInArrow(count, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    unsigned = F.col("gram").bitwiseXOR(F.lit(-(1 << 63)))
    rank = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), unsigned))
    best = sums.withColumn("rank", rank).where(F.col("rank") <= TOP).orderBy("lang", "rank").collect()
    out: dict[str, list[int]] = {lang: [] for lang in sorted(r["lang"] for r in known)}
    for r in best:
        out[r["lang"]].append(r["gram"])
    return {lang: p for lang, p in out.items() if p}


def predict(docs: DataFrame, profiles: dict[str, list[int]], id_col: str = "doc_id", text_col: str = "text", keep: list[str] | None = None) -> DataFrame:
    """(columns to keep, default the id; lang_pred, score) for each row."""
    langs = sorted(profiles)

    def one(arrow):
        import numpy as np
        import pyarrow as pa

        relieve()
        # all profiles as one list sorted by n-gram: where an n-gram's entries begin, their languages and ranks
        grams_of = np.concatenate([np.asarray(profiles[x], np.int64) for x in langs]) if langs else np.zeros(0, np.int64)
        lang_of = np.repeat(np.arange(len(langs)), [len(profiles[x]) for x in langs])
        rank_of = np.concatenate([np.arange(len(profiles[x])) for x in langs]) if langs else np.zeros(0, np.int64)
        order = np.argsort(grams_of, kind="stable")
        lang_of, rank_of = lang_of[order], rank_of[order]
        codes, begins, times = np.unique(grams_of[order], return_index=True, return_counts=True)
        for batch in arrow:
            for i in range(0, batch.num_rows, 1_000):
                part = batch.slice(i, 1_000)
                preds, scores = [], []
                for text in part.column(at_text).to_pylist():
                    own = profile(*counted(text)).astype(np.int64) if text and langs else ()
                    if len(own):
                        at = np.minimum(np.searchsorted(codes, own), len(codes) - 1)
                        place = np.flatnonzero(codes[at] == own)
                        n = times[at[place]]
                        entry = np.repeat(begins[at[place]] - np.cumsum(n) + n, n) + np.arange(n.sum())
                        # an n-gram that a language lacks counts TOP; those that it has, the distance of the ranks
                        nearer = np.abs(rank_of[entry] - np.repeat(place, n)) - TOP
                        far = TOP * len(own) + np.bincount(lang_of[entry], nearer, len(langs))
                        best = int(far.argmin())
                        preds.append(langs[best])
                        scores.append(1.0 - float(far[best]) / (TOP * len(own)))
                    else:
                        preds.append(UNKNOWN)
                        scores.append(0.0)
                columns = [part.column(c) for c in range(len(names))]
                yield pa.RecordBatch.from_arrays([*columns, pa.array(preds, pa.string()), pa.array(scores, pa.float64())], names=[*names, "lang_pred", "score"])

    kept = docs.select(*(keep or [id_col]))
    names = list(kept.columns)
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in kept.schema)
    # a text that is kept serves for the count too: twice in a batch, it takes twice the memory
    at_text = names.index(text_col) if text_col in names else len(names)
    rows = docs.select(*[F.col(c) for c in names], *[F.col(text_col).alias("__text")] * (at_text == len(names)))
    return rows.mapInArrow(one, f"{kinds}, lang_pred string, score double")
