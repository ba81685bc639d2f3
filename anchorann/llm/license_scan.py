"""License scans: templates found in texts by MinHash bands over overlapping windows, then containment.

Words are runs of letters and digits in lower case; a shingle is a run of SHINGLE words, for templates of
fewer words the whole template. For a template of T shingles, a text has windows of 2 T shingles that begin
every T / 2 shingles (at least every one), so that any place of the template lies within a window. BANDS
MinHash functions make one band each. A window is retrieved if in some band its least hash is the
template's; a window that holds the share `least` of a template is retrieved with at least
band_probability(least). A retrieved window is a match if it holds that share of the template's distinct
shingles, exactly.

A band can only agree where the one shingle stands that has the template's least hash. Windows are
therefore looked at around those shingles alone, which changes nothing in what is retrieved. All of it
is narrow work on the scanned row; only matches are shuffled. Templates may have any number and length:
those that a pass cannot hold (PASS_TEMPLATES, PASS_SHINGLES) take further passes.

Null, empty and short texts have no shingles and no matches; a template without words is refused.
Repeated rows give the rows of one document with doubled window counts. Empty tables give none. A text's
shingles are held as one array (8 bytes a word); a place takes along a slice as long as its template's
windows reach, one place at a time.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .license_texts import LICENSES

SHINGLE = 5
BANDS = 16
#: Templates and shingles of all templates that one pass over the texts holds (what is broadcast: 8 MB).
PASS_TEMPLATES, PASS_SHINGLES = 1_000, 1_000_000


def band_probability(share: float) -> float:
    """Least probability that a window holding this share of a template's shingles is retrieved."""
    alike = share / (2 + 1 - share)
    return 1 - (1 - alike) ** BANDS


def words_of(text: Column) -> Column:
    return F.array_remove(F.split(F.lower(text), r"[^\p{L}\p{N}]+"), "")


def shingles(words: Column, size: int) -> Column:
    """Hashes of the runs of `size` words, in order; empty for null and short texts."""
    run = F.transform(F.sequence(F.lit(0), F.size(words) - size), lambda i: F.xxhash64(*[F.get(words, i + k) for k in range(size)]))
    return F.when(F.size(words) >= size, run).otherwise(F.array().cast("array<long>"))


def with_shingles(rows: DataFrame, text_col: str, size: int) -> DataFrame:
    return rows.withColumn("words", words_of(F.col(text_col))).withColumn("run", shingles(F.col("words"), size)).drop("words", text_col)


def banded(x: Column, band: Column) -> Column:
    """Hash of a shingle in a band."""
    return F.xxhash64(x, band)


def template_words(spark: SparkSession, templates: dict[str, str]) -> dict[str, int]:
    rows = spark.createDataFrame(sorted(templates.items()), "template_id string, text string")
    found = {r["template_id"]: r["n"] for r in rows.select("template_id", F.coalesce(F.size(words_of(F.col("text"))), F.lit(0)).alias("n")).collect()}
    if bad := sorted(t for t, n in found.items() if n < 1):
        raise ValueError(f"templates without words: {bad}")
    return found


def in_passes(sizes: dict[str, int]) -> list[tuple[int, list[str]]]:
    """(words a shingle, templates) of each pass over the texts."""
    out: list[tuple[int, list[str]]] = []
    held = 0
    for name, n in sorted(sizes.items(), key=lambda x: (min(SHINGLE, x[1]), x[1], x[0])):
        size = min(SHINGLE, n)
        if not out or out[-1][0] != size or len(out[-1][1]) == PASS_TEMPLATES or held + n > PASS_SHINGLES:
            out.append((size, []))
            held = 0
        out[-1][1].append(name)
        held += n
    return out


def scan(docs: DataFrame, templates: dict[str, str] = LICENSES, least: float = 0.8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, template_id, windows, start_word, n_words, containment): matches by document and template,
    with the number of windows that match and the best one."""
    passes = in_passes(template_words(docs.sparkSession, templates))
    found = [scan_pass(docs, {t: templates[t] for t in names}, size, least, id_col, text_col) for size, names in passes]
    if not found:
        raise ValueError("no templates")
    return reduce(DataFrame.unionByName, found)


def scan_pass(docs: DataFrame, templates: dict[str, str], size: int, least: float, id_col: str, text_col: str) -> DataFrame:
    spark = docs.sparkSession
    given = with_shingles(spark.createDataFrame(sorted(templates.items()), "template_id string, text string"), "text", size)
    given = given.select("template_id", F.array_distinct("run").alias("own"), F.size("run").alias("t"))
    bands = given.withColumn("band", F.explode(F.sequence(F.lit(0), F.lit(BANDS - 1))))
    first = F.array_min(F.transform("own", lambda x: F.struct(banded(x, F.col("band")).alias("hash"), x.alias("shingle"))))
    anchors = bands.select("template_id", "band", "t", first.alias("first")).select("template_id", "band", "t", "first.*").collect()  # BANDS a template
    wanted = sorted({r["shingle"] for r in anchors})
    table = spark.createDataFrame([tuple(r) for r in anchors], "template_id string, band int, t int, hash long, shingle long")

    rows = with_shingles(docs.select(F.col(id_col), F.col(text_col).alias("__text")), "__text", size)
    at = F.filter(F.transform("run", lambda x, i: F.when(x.isin(wanted), i)), lambda i: i.isNotNull())
    # no condition on the arrays: it would be pushed below their projection and evaluate them anew for each element
    places = rows.withColumn("at", at).select(id_col, "run", F.explode_outer("at").alias("p")).where("p is not null")
    places = places.withColumn("shingle", F.get("run", F.col("p")))
    met = places.join(F.broadcast(table), "shingle")  # at most PASS_TEMPLATES * BANDS rows
    # a place takes along no more of the text than its windows can cover
    base = F.greatest(F.col("p") - 2 * F.col("t"), F.lit(0))
    met = met.select(id_col, "template_id", "band", "t", "hash", "p", base.alias("base"), F.slice("run", base + 1, 4 * F.col("t") + 1).alias("near"))

    step = F.greatest(F.floor(F.col("t") / 2), F.lit(1)).cast("int")
    first = F.greatest(F.ceil((F.col("p") - 2 * F.col("t") + 1) / step), F.lit(0)).cast("int")
    met = met.withColumn("step", step).withColumn("k", F.explode(F.sequence(first, F.floor(F.col("p") / F.col("step")).cast("int"))))
    window = F.slice("near", F.col("k") * F.col("step") - F.col("base") + 1, 2 * F.col("t"))
    met = met.withColumn("start", F.col("k") * F.col("step")).where(F.col("start") >= F.col("base")).withColumn("window", window)
    met = met.where(F.array_min(F.transform("window", lambda x: banded(x, F.col("band")))) == F.col("hash"))
    met = met.join(F.broadcast(given.select("template_id", "own")), "template_id")  # at most PASS_SHINGLES shingles
    # what both share comes in the order of the window: its first element is where the match begins, or ends from behind
    back = F.reverse("window")
    met = met.withColumn("shared", F.array_intersect("window", "own")).withColumn("containment", F.size("shared") / F.size("own"))
    met = met.where((F.col("containment") >= least) & (F.size("shared") > 0))
    begin = F.array_position("window", F.get("shared", F.lit(0))) - 1
    end = F.size("window") - F.array_position(back, F.get(F.array_intersect(back, F.col("own")), F.lit(0))) + size
    met = met.withColumn("from", (F.col("start") + begin).cast("int")).withColumn("to", (F.col("start") + end).cast("int"))
    best = F.max_by(F.struct("from", "to", "containment"), F.struct("containment", -F.col("from"), F.col("to")))
    per = met.groupBy(id_col, "template_id").agg(F.count_distinct("start").alias("windows"), best.alias("best"))
    return per.select(id_col, "template_id", "windows", F.col("best.from").alias("start_word"), (F.col("best.to") - F.col("best.from")).alias("n_words"), "best.containment")


def read_templates(spark: SparkSession, folder: str) -> dict[str, str]:
    """Templates from the text files of a folder, by their names without the ending: full license texts, say."""
    from pathlib import PurePath

    rows = spark.read.text(folder, wholetext=True).select(F.input_file_name(), "value").collect()  # a set of templates
    return {PurePath(name).stem: text for name, text in rows}
