"""Near-duplicate texts: Jaccard similarity of word shingles, found with MinHash codes and a Hamming join.

1. Every text gets its set of distinct shingles as 64-bit hashes, the size and a 128-bit digest of the set,
   and a signature: CODES MinHash codes of 16 bits. Texts with equal sets are one class from here on.
2. Two signatures at a distance (number of differing codes) of at most RADIUS agree, by the pigeonhole
   principle, in one of the CHUNKS chunks up to RADIUS // CHUNKS codes. Each class is therefore entered
   under every chunk with every choice of allowed wrong codes left out; classes that share an entry are
   candidates, which takes in all pairs under the distance; those beyond WIDEST are not looked at. A pair at
   the similarity asked for is missed by either with a probability of a few in a million (miss_rate()).
3. Links. Every class is compared, on the full sets, with the smallest class in its entries that it shares
   most entries with; components of these links are contracted. Entries that still hold more than one
   component say which classes have candidates elsewhere. Classes stay in blocks of about BLOCK that are
   much alike; a class with candidates in a block visits it and is compared with all of it, on the full
   sets. Neither step lists the pairs of a group of near copies, linked or just below the threshold.

Texts: null, empty or without words have no shingles and link with nothing; shorter texts than a shingle
are one shingle. Repeated rows and equal texts are one class. A row without an id links with nothing and
has no component; it is kept. Empty tables give empty results. Long texts are hashed PART bytes at a time
and take some 40 bytes a word beyond their own size.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, materialise, meet, meet_few
from .components import components
from .tokens import relieve

CODES, CHUNKS, RADIUS = 32, 8, 15
#: Pairs that share an entry are looked at up to this distance.
WIDEST = RADIUS + 4
#: Classes whose texts one call compares with as many others.
BLOCK = 512
#: Classes of an entry whose signatures one call compares with as many others.
ENTRY_BLOCK = 4_096
#: Rows of small groups that are handed to one call together.
CALL_SIGNATURES, CALL_TEXTS = 16_384, 256
#: Bytes worked on at a time.
PART = 1_000_000
#: Base of the words' polynomials.
BASE = 0x9E3779B97F4A7C15

LOWER = {c: c + 32 for c in range(65, 91)}
SPACES = re.compile("[\x20\x09-\x0d]+")


def chunk_errors() -> int:
    return RADIUS // CHUNKS


def entries_per_class() -> int:
    per = CODES // CHUNKS
    return CHUNKS * math.comb(per, chunk_errors())


def miss_rate(similarity: float) -> float:
    """Bound on the probability that a pair of this similarity shares no entry or lies beyond the widest distance."""
    per = CODES // CHUNKS
    found = sum(math.comb(per, e) * (1 - similarity) ** e * similarity ** (per - e) for e in range(chunk_errors() + 1))
    far = sum(math.comb(CODES, e) * (1 - similarity) ** e * similarity ** (CODES - e) for e in range(WIDEST + 1, CODES + 1))
    return (1 - found) ** CHUNKS + far


def mixed(x):
    """A bijection of 64-bit numbers that spreads their bits."""
    import numpy as np

    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> np.uint64(29))) * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(32))


def is_space(data):
    return (data == 32) | ((data >= 9) & (data <= 13))


def word_hashes(joined):
    """64-bit hashes of all words in UTF-8 bytes, and where each word begins.

    A word's hash is its polynomial in a fixed odd base, taken from running sums over all bytes, then spread
    and mixed with the word's length. Takes some 50 bytes of memory a byte; hashes_of() keeps to PART bytes."""
    import numpy as np

    space = is_space(joined)
    edge = np.flatnonzero(space[1:] != space[:-1]) + 1
    if len(space) and not space[0]:
        edge = np.concatenate([np.zeros(1, edge.dtype), edge])
    if len(space) and not space[-1]:
        edge = np.append(edge, len(space))
    first, last = edge[0::2], edge[1::2]
    base, inverse = np.uint64(BASE), pow(BASE, -1, 1 << 64)
    n = len(joined)
    powers = np.cumprod(np.concatenate([np.ones(1, np.uint64), np.full(max(0, n - 1), base, np.uint64)]))[:n]
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum((lower_bytes(joined).astype(np.uint64) + np.uint64(1)) * powers)])
    back = np.cumprod(np.concatenate([np.ones(1, np.uint64), np.full(max(0, n - 1), np.uint64(inverse), np.uint64)]))[:n]
    return mixed((sums[last] - sums[first]) * back[first] + (last - first).astype(np.uint64)), first


def lower_bytes(data):
    import numpy as np

    return data + (((data >= 65) & (data <= 90)) * np.uint8(32))


def long_word_hash(data) -> int:
    """Hash of one word of any length, PART bytes at a time; equal to that of word_hashes()."""
    import numpy as np

    powers = np.cumprod(np.concatenate([np.ones(1, np.uint64), np.full(PART - 1, np.uint64(BASE), np.uint64)]))
    total, shift = 0, 1
    for at in range(0, len(data), PART):
        part = lower_bytes(data[at : at + PART]).astype(np.uint64) + np.uint64(1)
        total += shift * int((part * powers[: len(part)]).sum(dtype=np.uint64))
        shift = shift * pow(BASE, len(part), 1 << 64) % (1 << 64)
    return int(mixed(np.asarray([(total + len(data)) % (1 << 64)], np.uint64))[0])


def hashes_of(joined):
    """word_hashes() of bytes of any number: cut at white space into parts of at most PART bytes, words longer than that alone."""
    import numpy as np

    if len(joined) <= PART:
        return word_hashes(joined)
    hashes, begins, at = [], [], 0
    while at < len(joined):
        end = min(at + PART, len(joined))
        if end < len(joined):
            gaps = np.flatnonzero(is_space(joined[at:end]))
            if len(gaps):
                end = at + int(gaps[-1]) + 1
            else:  # a word longer than a part: to its end
                while end < len(joined):
                    gaps = np.flatnonzero(is_space(joined[end : end + PART]))
                    end = end + int(gaps[0]) if len(gaps) else min(end + PART, len(joined))
                    if len(gaps):
                        break
                hashes.append(np.asarray([long_word_hash(joined[at:end])], np.uint64))
                begins.append(np.asarray([at], np.int64))
                at = end
                continue
        h, first = word_hashes(joined[at:end])
        hashes.append(h)
        begins.append(first + at)
        at = end
    return np.concatenate(hashes), np.concatenate(begins)


def hashes_by_text(texts: list[str | None]):
    """Hashes of all words of the texts, one after the other, and where each text's words begin."""
    import numpy as np

    data = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
    lengths = np.fromiter(map(len, data), np.int64, len(data))
    hashes, first = hashes_of(np.frombuffer(b" ".join(data) + b" ", np.uint8))
    return hashes, np.searchsorted(first, np.cumsum(lengths + 1) - lengths - 1)


def shingle_sets(texts: list[str | None], words: int) -> Iterator:
    """The sorted distinct shingle hashes of each text."""
    import numpy as np

    at = 0
    while at < len(texts):
        end, size = at, 0
        while end < len(texts) and (end == at or size + len(texts[end] or "") <= PART):
            size += len(texts[end] or "")
            end += 1
        hashes, begins = hashes_by_text(texts[at:end])
        ends = np.append(begins[1:], len(hashes))
        step = np.uint64(0xD6E8FEB86659FD93)
        run = hashes[: max(0, len(hashes) - words + 1)].copy()
        for k in range(1, words):
            run = mixed(run * step + hashes[k : k + len(run)])
        for a, b in zip(begins.tolist(), ends.tolist(), strict=True):
            if b - a >= words:
                yield np.unique(run[a : b - words + 1])
            elif b > a:
                whole = hashes[a : a + 1]
                for k in range(1, b - a):
                    whole = mixed(whole * step + hashes[a + k : a + k + 1])
                yield mixed(whole ^ np.uint64(b - a))
            else:
                yield np.zeros(0, np.uint64)
        at = end


def multipliers():
    import numpy as np

    rng = np.random.default_rng(20240229)
    return rng.integers(1, 1 << 63, CODES, dtype=np.uint64) * np.uint64(2) + np.uint64(1), rng.integers(0, 1 << 63, CODES, dtype=np.uint64)


def signature(shingles, factors, shifts):
    """CODES codes of 16 bits of a non-empty set."""
    import numpy as np

    out = np.empty(CODES, np.uint64)
    for i in range(CODES):
        out[i] = (shingles * factors[i] + shifts[i]).min()
    return mixed(out) & np.uint64(0xFFFF)


def entries(codes):
    """The entries (64-bit numbers) of one signature: chunk, wrong codes left out, the codes that remain."""
    import numpy as np

    per, wrong = CODES // CHUNKS, chunk_errors()
    out = []
    for c in range(CHUNKS):
        chunk = codes[c * per : (c + 1) * per]
        for left in combinations(range(per), per - wrong):
            key = np.uint64(0)
            for i in left:
                key = key << np.uint64(16) | chunk[i]
            tag = c * 64 + sum(1 << i for i in left)
            out.append(key | np.uint64(tag) << np.uint64(16 * (per - wrong)))
    return np.asarray(out, np.uint64).astype(np.int64)


def describe(docs: DataFrame, id_col: str, text_col: str, words: int) -> DataFrame:
    """(id, n_shingles, set_1, set_2, codes): size, digest and packed codes of every document's set."""

    def one(arrow):
        import numpy as np
        import pyarrow as pa

        relieve()
        factors, shifts = multipliers()
        for batch in arrow:
            for i in range(0, batch.num_rows, 500):
                part = batch.slice(i, 500)
                sizes, d1, d2, codes = [], [], [], []
                for s in shingle_sets(part.column(1).to_pylist(), words):
                    sizes.append(len(s))
                    d1.append(int(np.bitwise_xor.reduce(mixed(s)).astype(np.int64)) if len(s) else 0)
                    d2.append(int(mixed(s * np.uint64(0xA24BAED4963EE407)).sum(dtype=np.uint64).astype(np.int64)) if len(s) else 0)
                    codes.append(signature(s, factors, shifts).astype("<u2").tobytes() if len(s) else None)
                yield pa.RecordBatch.from_arrays(
                    [part.column(0).cast(pa.int64()), pa.array(sizes, pa.int64()), pa.array(d1, pa.int64()), pa.array(d2, pa.int64()), pa.array(codes, pa.binary())],
                    names=["id", "n_shingles", "set_1", "set_2", "codes"],
                )

    picked = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("t"))
    return picked.mapInArrow(one, "id long, n_shingles long, set_1 long, set_2 long, codes binary")


def enter(classes: DataFrame) -> DataFrame:
    """(entry, id, n) from (id, n, codes)."""

    def one(arrow):
        import numpy as np
        import pyarrow as pa

        for batch in arrow:
            for i in range(0, batch.num_rows, 2_000):
                part = batch.slice(i, 2_000)
                keys = [entries(np.frombuffer(c, "<u2").astype(np.uint64)) for c in part.column(2).to_pylist()]
                if keys:
                    per = len(keys[0])
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(np.concatenate(keys)), pa.array(np.repeat(part.column(0).to_numpy(), per)), pa.array(np.repeat(part.column(1).to_numpy(), per))], names=["entry", "id", "n"]
                    )

    return classes.select("id", "n", "codes").mapInArrow(one, "entry long, id long, n long")


def confirm(pairs: DataFrame, texts: DataFrame, words: int, percent: int) -> DataFrame:
    """The pairs (a, b) whose full sets have 100 * common >= percent * union; texts: (id, t)."""

    def one(arrow):
        import numpy as np
        import pyarrow as pa

        held: dict[int, object] = {}
        for batch in arrow:
            for i in range(0, batch.num_rows, 200):
                part = batch.slice(i, 200)
                a, b = part.column(0).to_pylist(), part.column(1).to_pylist()
                new = {}
                for ids, column in ((a, 2), (b, 3)):
                    for x, t in zip(ids, part.column(column).to_pylist(), strict=True):
                        if x not in held:
                            new[x] = t
                if len(held) > 2_000:
                    held = {}
                    new = dict(zip(a + b, part.column(2).to_pylist() + part.column(3).to_pylist(), strict=True))
                held.update(zip(new, shingle_sets(list(new.values()), words), strict=True))
                keep = []
                for x, y in zip(a, b, strict=True):
                    common = len(np.intersect1d(held[x], held[y], assume_unique=True))
                    keep.append(100 * common >= percent * (len(held[x]) + len(held[y]) - common))
                yield part.select([0, 1]).filter(pa.array(keep))

    left = meet(pairs, texts.select(F.col("id").alias("a"), F.col("t").alias("t_a")), "a")
    both = meet(left, texts.select(F.col("id").alias("b"), F.col("t").alias("t_b")), "b").select("a", "b", "t_a", "t_b")
    return both.mapInArrow(one, "a long, b long")


def place_classes(classes: DataFrame, found: DataFrame, star: DataFrame) -> DataFrame:
    """(id, n, codes, component, home, slot): a class's component so far, and the block in which it stays.

    Home is the component of the hub that the class was compared with, so that classes which are much
    alike but not linked share one; a home is dealt out into slots of about BLOCK classes."""
    of = found.select(F.col("node").alias("id"), "component")
    now = meet(classes, of, "id", "left").withColumn("component", F.coalesce("component", "id"))
    hub = meet(star, found.select(F.col("node").alias("b"), F.col("component").alias("hub")), "b", "left").select(F.col("a").alias("id"), F.coalesce("hub", "b").alias("hub"))
    now = meet(now, hub, "id", "left").withColumn("home", F.coalesce("hub", "component")).drop("hub")
    # one row in BLOCK classes at most: homes of a single slot need no join partner
    sizes = now.groupBy("home").agg(F.ceil(F.count("*") / BLOCK).alias("slots")).where("slots > 1")
    slots = F.coalesce("slots", F.lit(1).cast("long"))
    return meet_few(now, materialise(sizes, "home-sizes"), "home", "left").select("id", "n", "codes", "component", "home", F.pmod(F.xxhash64("id"), slots).alias("slot"))


def together(rows: DataFrame, keys: list[str], n: int, size: int) -> DataFrame:
    """rows with `call`: groups of the keys, whole, dealt into calls of about `size` of the n rows."""
    return rows.withColumn("call", F.pmod(F.xxhash64(*keys), F.lit(max(1, -(-n // size)))))


def slices(frame, keys: list[str]):
    """The groups of a call: arrays of row numbers."""
    import numpy as np

    columns = [frame[k].to_numpy() for k in reversed(keys)]
    order = np.lexsort(columns)
    change = np.zeros(len(order), bool)
    for c in columns:
        change[1:] |= c[order][1:] != c[order][:-1]
    return np.split(order, np.flatnonzero(change))


def visits(entered: DataFrame, placed: DataFrame, percent: int) -> DataFrame:
    """(id, home, slot): classes that have a candidate of another component in that block.

    Within entries, by sizes and signatures; a pair is looked at in its first common entry only."""
    rows = meet(entered.select("entry", "id"), placed, "id")
    per = rows.groupBy("entry").agg(F.min("component").alias("c1"), F.max("component").alias("c2"), F.count("*").alias("members"))
    open_entries = per.where("c1 <> c2").select("entry", F.ceil(F.col("members") / ENTRY_BLOCK).cast("int").alias("blocks"), "members")
    open_entries = materialise(open_entries, "open-entries")
    n = open_entries.agg(F.sum(F.col("members") * F.col("blocks"))).first()[0] or 0
    rows = meet(rows, open_entries.drop("members"), "entry")
    # every pair of blocks of an entry is a task's share; an entry that fits a block is one share
    rows = rows.withColumn("own", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    rows = rows.select("entry", F.least("own", "other").alias("p"), F.greatest("own", "other").alias("q"), "own", "id", "n", "component", "home", "slot", "codes")

    def compare(frame):
        import numpy as np
        import pandas as pd

        all_codes = np.frombuffer(b"".join(frame["codes"]), "<u2").reshape(len(frame), CODES)
        columns = [frame[c].to_numpy() for c in ("id", "n", "component", "own", "home", "slot", "entry", "p", "q")]
        out = set()
        for at in slices(frame, ["entry", "p", "q"]):
            codes = all_codes[at]
            ids, n, comp, own, home, slot, entry, p, q = (c[at] for c in columns)
            tag = int(entry[0]) >> (16 * (CODES // CHUNKS - chunk_errors()))
            chunk, first_choice = tag // 64, tag % 64 == (1 << (CODES // CHUNKS - chunk_errors())) - 1
            left, right = np.flatnonzero(own == p[0]), np.flatnonzero(own == q[0])
            for i in left:
                other = comp[right] != comp[i]
                if p[0] == q[0]:
                    other &= ids[right] > ids[i]
                others = right[other & (100 * np.minimum(n[right], n[i]) >= percent * np.maximum(n[right], n[i]))]
                if not len(others):
                    continue
                wrong = (codes[others] != codes[i]).reshape(len(others), CHUNKS, -1).sum(2)
                near = (wrong.sum(1) <= WIDEST) & ((wrong <= chunk_errors()).argmax(1) == chunk) & (first_choice | (wrong[:, chunk] == chunk_errors()))
                for j in others[near]:
                    # one of the two travels: that of the greater home number
                    a, b = (i, j) if (home[i], slot[i], ids[i]) >= (home[j], slot[j], ids[j]) else (j, i)
                    out.add((ids[a], home[b], slot[b]))
        return pd.DataFrame(list(out), columns=["id", "home", "slot"], dtype="int64")

    return together(rows, ["entry", "p", "q"], n, CALL_SIGNATURES).groupBy("call").applyInPandas(compare, "id long, home long, slot long").distinct()


def rest_links(visiting: DataFrame, placed: DataFrame, texts: DataFrame, words: int, percent: int) -> DataFrame:
    """Links (a, b) of visitors to classes of the block, on the full sets; one for each component linked to."""
    runs = visiting.groupBy("home", "slot").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("runs"))
    come = visiting.join(runs, ["home", "slot"]).withColumn("run", F.pmod(F.xxhash64("id"), F.col("runs")).cast("int"))
    come = meet(come, placed.select("id", "component"), "id").select("home", "slot", "run", "id", "component", F.lit(True).alias("comes"))
    stay = placed.select("id", "component", "home", "slot").join(runs, ["home", "slot"])
    stay = stay.withColumn("run", F.explode(F.sequence(F.lit(0), F.col("runs") - 1))).select("home", "slot", "run", "id", "component", F.lit(False).alias("comes"))
    rows = materialise(come.unionByName(stay), "meetings")
    n = rows.count()
    rows = meet(together(rows, ["home", "slot", "run"], n, CALL_TEXTS), texts, "id")

    def compare(frame):
        import numpy as np
        import pandas as pd

        out: list[tuple[int, int]] = []
        comes, all_ids, all_comps, texts = frame["comes"].to_numpy(), frame["id"].to_numpy(), frame["component"].to_numpy(), frame["t"].tolist()
        for at in slices(frame, ["home", "slot", "run"]):
            stay, come = at[~comes[at]], at[comes[at]]
            if not len(stay) or not len(come):
                continue
            sets = list(shingle_sets([texts[i] for i in stay], words))
            sizes = np.array([len(x) for x in sets])
            known, where_known = np.unique(np.concatenate(sets), return_inverse=True)
            starts = np.cumsum(sizes) - sizes
            ids, comp = all_ids[stay], all_comps[stay]
            mark = np.zeros(len(known) + 1, np.int64)
            for i, own in zip(come, shingle_sets([texts[i] for i in come], words), strict=True):
                where = np.searchsorted(known, own)
                where = np.where(known[np.minimum(where, len(known) - 1)] == own, where, len(known))
                mark[where] = 1
                mark[-1] = 0
                common = np.add.reduceat(mark[where_known], starts)
                mark[where] = 0
                linked = np.flatnonzero((100 * common >= percent * (sizes + len(own) - common)) & (comp != all_comps[i]) & (ids != all_ids[i]))
                for j in linked[np.unique(comp[linked], return_index=True)[1]]:
                    out.append((all_ids[i], ids[j]))
        return pd.DataFrame(out, columns=["a", "b"], dtype="int64")

    return rows.groupBy("call").applyInPandas(compare, "a long, b long")


def near_duplicates(docs: DataFrame, words: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, n_shingles, component_id, kept) for each row of docs."""
    described = materialise(describe(docs, id_col, text_col, words), "shingled")
    having = described.where("n_shingles > 0 AND id IS NOT NULL")
    classes = having.groupBy("set_1", "set_2", "n_shingles").agg(F.min("id").alias("id"), F.min("codes").alias("codes"))
    classes = materialise(classes.withColumnRenamed("n_shingles", "n"), "classes")
    entered = materialise(enter(classes), "entries")

    hubs = entered.groupBy("entry").agg(F.min("id").alias("b"), F.min("n").alias("n1"), F.max("n").alias("n2"), F.count("*").alias("members")).where("members > 1").select("entry", "b")
    shared = meet(entered, hubs, "entry").where("id <> b").groupBy(F.col("id").alias("a"), "b").count()
    star = shared.groupBy("a").agg(F.max_by("b", F.struct("count", -F.col("b"))).alias("b"))
    wanted = materialise(star, "star")
    texts = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("t"))
    links = materialise(confirm(wanted, texts, words, percent), "star-links")
    found = materialise(components(links), "star-components")

    placed = materialise(place_classes(classes, found, wanted), "placed")
    visiting = materialise(visits(entered, placed, percent), "visits")
    more = materialise(rest_links(visiting, placed, texts, words, percent), "rest-links")
    if not more.isEmpty():
        star_found, found = found, components(links.unionByName(more))
        discard(star_found)
    discard(entered, wanted, links, placed, visiting, more)
    of_class = meet(classes, found.select(F.col("node").alias("id"), "component"), "id", "left").select("set_1", "set_2", F.col("n").alias("n_shingles"), F.coalesce("component", "id").alias("c"))
    out = meet(described, of_class, ["set_1", "set_2", "n_shingles"], "left")
    component = F.when((F.col("n_shingles") > 0) & F.col("id").isNotNull(), F.coalesce("c", "id")).otherwise(F.col("id"))
    return out.select(F.col("id").alias(id_col), "n_shingles", component.alias("component_id")).withColumn("kept", F.coalesce(F.col(id_col) == F.col("component_id"), F.lit(True)))
