"""Best-fit packing of token sequences, improved by swaps.

Documents longer than a sequence are cut into whole sequences, the first piece taking the rest. Whole
pieces fill sequences of their own. The others are dealt into groups of about GROUP pieces; in a group
each piece, longest first, goes to the fullest bin that still holds it. Then bins give, the emptiest
first: their pieces move to fuller bins with room, or change places one for one, two for one or one for
two, wherever that raises the sum of squared fills. A group ends at the least number of bins that its
tokens need, or when no two underfull bins have such an exchange left.

Null texts are empty documents (the end id alone). Repeated rows are packed as rows of their own;
empty tables give empty results.
"""

from __future__ import annotations

import zlib

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common
from .tokens import encode_arrow, encoder_of

#: Pieces that one call packs.
GROUP = 8_192


def best_fit(lengths: list[int], size: int) -> list[list[int]]:
    """Bins of indexes: longest pieces first, each to the fullest bin that holds it."""
    with_room: list[list[int]] = [[] for _ in range(size + 1)]  # bins by room left
    bins: list[list[int]] = []
    some_room = 0  # bit r: there is a bin with room r
    for i in sorted(range(len(lengths)), key=lambda i: -lengths[i]):
        n = lengths[i]
        fitting = some_room >> n
        if fitting:
            room = n + ((fitting & -fitting).bit_length() - 1)
            b = with_room[room].pop()
            if not with_room[room]:
                some_room &= ~(1 << room)
        else:
            room = size
            b = len(bins)
            bins.append([])
        bins[b].append(i)
        with_room[room - n].append(b)
        some_room |= 1 << (room - n)
    return bins


class Underfull:
    """Bins by the lengths that they can give back: one look over all takers finds what a giver can change."""

    def __init__(self, bins: list[list[int]], lengths: list[int], size: int) -> None:
        self.bins, self.lengths, self.size = bins, lengths, size
        self.fill = np.array([sum(lengths[i] for i in x) for x in bins], np.int64)
        self.least = -(-int(self.fill.sum()) // size)
        kind = np.int16 if size < 16_000 else np.int32
        self.none = np.iinfo(kind).max
        # [b, v]: least length from v on that bin b can part with, as at most one piece and as two
        self.one = np.full((len(bins), size + 1), self.none, kind)
        self.two = np.full((len(bins), size + 1), self.none, kind)
        self.changed = np.zeros(len(bins), np.int64)  # time of the last change of a bin
        self.checked = np.full(len(bins), -1, np.int64)  # time at which the bin last found no taker
        self.clock = 0
        for b in range(len(bins)):
            self.enter(b)

    def pairs(self, b: int) -> np.ndarray:
        """Sums of two pieces of the bin, each once."""
        n = np.sort([self.lengths[i] for i in self.bins[b]])
        kept, times = np.unique(n, return_counts=True)
        x, y = np.triu_indices(len(kept), 1)
        return np.unique(np.concatenate([kept[x] + kept[y], 2 * kept[times > 1]]))

    def enter(self, b: int) -> None:
        if self.fill[b] >= self.size:
            return  # full bins take no part
        ones = [0, *(self.lengths[i] for i in self.bins[b])]
        for table, sums in ((self.one, ones), (self.two, self.pairs(b) if len(ones) > 2 else [])):
            row = table[b]
            row[:] = self.none
            row[sums] = sums
            table[b] = np.minimum.accumulate(row[::-1])[::-1]

    def find(self, giver: int) -> tuple[int, int, int, int, int] | None:
        """(taker, given, pieces given, got back, most pieces got back) that raises the sum of squared fills most; None if nothing does.

        Only takers that changed since the giver last found none are looked at."""
        new = (self.fill >= self.fill[giver]) & (self.fill < self.size) & (self.changed > self.checked[giver])
        new[giver] = False
        takers = np.flatnonzero(new)
        if not len(takers):
            return None
        room = (self.size - self.fill[takers])[None, :]
        ones = np.unique([self.lengths[i] for i in self.bins[giver]])
        cases = [(ones, 1, self.one, 1), (ones, 1, self.two, 2)]
        if len(self.bins[giver]) > 1:
            cases.append((self.pairs(giver), 2, self.one, 1))
        gains = []
        for given, _, table, _ in cases:
            low = np.maximum(given[:, None] - room, 0)
            gains.append(given[:, None] - table[takers[None, :], low].astype(np.int64))
        most = np.max([g.max(0) for g in gains], axis=0)
        able = np.flatnonzero(most > 0)
        if not len(able):
            return None
        t = able[np.argmax(most[able] * (self.fill[takers[able]] - self.fill[giver] + most[able]))]
        for (given, n, _, m), gain in zip(cases, gains, strict=True):
            g = int(gain[:, t].argmax())
            if gain[g, t] == most[t]:
                return int(takers[t]), int(given[g]), n, int(given[g] - most[t]), m
        raise AssertionError("no case has the best gain")

    def members(self, b: int, total: int, n: int) -> list[int]:
        """Pieces of the bin, n of them or none, that come to total."""
        if not total:
            return []
        if n == 1:
            return [next(i for i in self.bins[b] if self.lengths[i] == total)]
        seen: dict[int, int] = {}
        for i in self.bins[b]:
            if total - self.lengths[i] in seen:
                return [seen[total - self.lengths[i]], i]
            seen[self.lengths[i]] = i
        raise AssertionError("no such pieces")

    def give(self, giver: int) -> bool:
        """Exchanges of one giver until it is empty or nothing helps; whether there was one."""
        any_change = False
        while self.bins[giver] and (found := self.find(giver)):
            taker, given, n, back, m = found
            out, into = self.members(giver, given, n), self.members(taker, back, m)
            self.bins[giver] = [i for i in self.bins[giver] if i not in out] + into
            self.bins[taker] = [i for i in self.bins[taker] if i not in into] + out
            self.clock += 1
            for b, more in ((giver, back - given), (taker, given - back)):
                self.fill[b] += more
                self.changed[b], self.checked[b] = self.clock, -1
                self.enter(b)
            any_change = True
        self.checked[giver] = self.clock
        return any_change


def improve(bins: list[list[int]], lengths: list[int], size: int) -> list[list[int]]:
    """Exchanges between underfull bins until none helps or no bin can go."""
    at = Underfull([list(b) for b in bins], lengths, size)
    left, helped = len(bins), True
    while helped and left > at.least:
        helped = False
        for giver in np.lexsort((np.arange(len(bins)), at.fill)).tolist():
            if not 0 < at.fill[giver] < size:
                continue
            if at.give(giver):
                helped = True
                if not at.bins[giver]:
                    left -= 1
                    if left <= at.least:
                        break
    return [b for b in at.bins if b]


def cut(n: int, size: int) -> list[tuple[int, int]]:
    """Pieces (start, length) of n ids; the first may be shorter."""
    first = n if n <= size else n % size or size
    return [(0, first)] + [(s, size) for s in range(first, n, size)]


def pieces(docs: DataFrame, tokenizer: str, spaced: bool, end_id: int, size: int, id_col: str, text_col: str, keep_ids: bool) -> DataFrame:
    """Rows (id, piece, start, length, ids_crc32[, ids]) of all documents' pieces."""

    def encode(arrow):
        import numpy as np
        import pyarrow as pa

        encoder = encoder_of(tokenizer, spaced)
        end = end_id.to_bytes(encoder.width, "little")
        names = ["k", "piece", "start", "length", "ids_crc32"] + ["ids"] * keep_ids
        types = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()] + [pa.binary()] * keep_ids
        for batch in arrow:
            rows: list[list] = [[] for _ in names]
            for k, packed in zip(batch.column(0).to_pylist(), encode_arrow(encoder, batch.column(1)), strict=True):
                ids = np.frombuffer(packed + end, f"<u{encoder.width}").astype("<u4")
                for p, (start, n) in enumerate(cut(len(ids), size)):
                    piece = ids[start : start + n].tobytes()
                    for column, x in zip(rows, (k, p, start, n, zlib.crc32(piece), piece), strict=False):
                        column.append(x)
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(rows, types, strict=True)], names=names)

    schema = "k long, piece int, start long, length long, ids_crc32 long" + ", ids binary" * keep_ids
    return docs.select(F.col(id_col).cast("long"), F.col(text_col)).mapInArrow(encode, schema).withColumnRenamed("k", id_col)


def pack(docs: DataFrame, tokenizer: str, spaced: bool = True, end_id: int = 2, size: int = 1024, id_col: str = "doc_id", text_col: str = "text", keep_ids: bool = False) -> DataFrame:
    """One row a piece with sequence_id and offset; keep_ids adds the ids themselves (little-endian, 4 bytes each)."""
    rows = pieces(docs, tokenizer, spaced, end_id, size, id_col, text_col, keep_ids)
    rows = common.materialise(rows.withColumn("uid", F.monotonically_increasing_id()), "pack-pieces")
    short = rows.where(F.col("length") < size)
    groups = max(1, -(-short.count() // GROUP))

    def place(key, frame):
        lengths = frame["length"].tolist()
        bins = improve(best_fit(lengths, size), lengths, size)
        sequence, offset = [0] * len(lengths), [0] * len(lengths)
        for b, members in enumerate(bins):
            at = 0
            for i in members:
                sequence[i], offset[i] = (int(key[0]) << 32) + b, at
                at += lengths[i]
        return frame.assign(sequence_id=sequence, offset=offset)

    # the ids of pieces stay where they are: only places and lengths meet in a group
    slim = short.drop("ids").withColumn("g", F.pmod(F.xxhash64("uid"), F.lit(groups)))
    columns = [c for c in slim.columns if c != "g"]
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in slim.select(columns).schema)
    placed = slim.groupBy("g").applyInPandas(lambda k, f: place(k, f)[[*columns, "sequence_id", "offset"]], f"{kinds}, sequence_id long, offset long")
    full = rows.where(F.col("length") == size).drop("ids").withColumn("sequence_id", -1 - F.col("uid")).withColumn("offset", F.lit(0).cast("long"))
    out = placed.unionByName(full)
    if keep_ids:
        out = out.join(rows.select("uid", "ids"), "uid")
    return out.drop("uid")
