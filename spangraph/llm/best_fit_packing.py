"""Best-fit packing of documents into sequences, improved by swaps.

Documents longer than a sequence are cut into whole sequences and a rest; all
pieces keep their tokens. Pieces are dealt at random into groups of about
``GROUP`` and each group is packed by itself: best fit over descending lengths,
then local search. A group wastes less than a sequence beyond what best fit
leaves, one in thousands, and its memory is bounded whatever the corpus.

The local search goes through the underfull sequences from the emptiest on and,
against all the others at once, moves a piece, exchanges one for one, or two for
one, whichever raises the sum of squared fills most. It stops when no sequence
gains, or early at the bound that the token total gives.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spangraph.llm.common import lean, settle, ship, small
from spangraph.llm.tokens import encoder

#: Pieces that are packed together.
GROUP = 1 << 14
#: Columns that say where a document stands: number of the file, and row in it.
PLACE = ("place_file", "place_row")
#: Rows of a file whose pieces go into the same group.
TOGETHER = 512
#: Most steps of the local search of a group, and pieces of a giver up to which pairs of them are tried.
STEPS, PAIRS_OF = 20_000, 24
#: Text pieces whose ids a worker remembers, and where packing follows other stages, whose heap the JVM beside it keeps.
PIECES_KNOWN, PIECES_KNOWN_IN_ORDER = 500_000, 100_000


def best_fit(lengths: list[int], size: int) -> list[list[int]]:
    """Bins of indices: each length, longest first, goes where it leaves least room."""
    bins: list[list[int]] = []
    by_room: dict[int, list[int]] = {}
    rooms = 0  # bit r is set if some bin has r left
    for i in sorted(range(len(lengths)), key=lambda k: (-lengths[k], k)):
        x = lengths[i]
        fitting = rooms >> x
        if fitting:
            room = x + (fitting & -fitting).bit_length() - 1
            at = by_room[room].pop()
            if not by_room[room]:
                rooms &= ~(1 << room)
            bins[at].append(i)
        else:
            room, at = size, len(bins)
            bins.append([i])
        if room - x:
            by_room.setdefault(room - x, []).append(at)
            rooms |= 1 << (room - x)
    return bins


def improve(bins: list[list[int]], lengths: list[int], size: int, steps: int = STEPS) -> list[list[int]]:
    """Empty bins by local search; never more bins, never a piece lost.

    Givers are tried from the emptiest on, each against all other underfull bins
    at once, till a whole round of them gains nothing, the bound of the token
    total is reached, or ``steps`` steps are made.
    """
    length = np.array(lengths, np.int64)
    least = -(-int(length.sum()) // size)
    fill = np.array([sum(lengths[i] for i in b) for b in bins], np.int64)
    count = len(bins)
    if count <= least:
        return bins
    bins = [list(b) for b in bins]
    place = np.empty(len(lengths), np.int64)
    for k, b in enumerate(bins):
        place[b] = k
    open_ = np.flatnonzero(fill[place] < size)  # pieces of underfull bins
    moved = True
    while moved and count > least and steps > 0:
        moved = False
        for giver in np.argsort(fill, kind="stable").tolist():
            while bins[giver] and fill[giver] < size and steps > 0:
                plan = _gain(giver, bins[giver], length, place, open_, fill, size)
                if plan is None:
                    break
                steps, moved = steps - 1, True
                taker, give, take = plan
                for i in give:
                    bins[giver].remove(i)
                    bins[taker].append(i)
                    place[i] = taker
                for i in take:
                    bins[taker].remove(i)
                    bins[giver].append(i)
                    place[i] = giver
                change = int(length[list(give)].sum() - length[list(take)].sum())
                fill[giver] -= change
                fill[taker] += change
                if fill[taker] == size:
                    open_ = open_[place[open_] != taker]
            if not bins[giver] and fill[giver] == 0:
                count -= 1
                fill[giver] = size  # gone: neither gives nor takes
                if count <= least:
                    break
    return [b for b in bins if b]


def _gain(giver: int, own: list[int], length: np.ndarray, place: np.ndarray, open_: np.ndarray, fill: np.ndarray, size: int) -> tuple[int, tuple, tuple] | None:
    """The move or exchange that raises the sum of squared fills most: (taker, pieces given, pieces taken).

    With ``x`` tokens more in the taker, the sum rises by twice x times (taker's
    fill less giver's, plus x): so only what leaves the giver emptier than the
    taker was counts.
    """
    other = open_[place[open_] != giver]
    if not len(other):
        return None
    bin_of = place[other]
    room, ahead = size - fill[bin_of], fill[bin_of] - fill[giver]
    best, plan = 0, None

    def weigh(given: int, pieces: tuple, taken: np.ndarray | int, swap: bool) -> None:
        nonlocal best, plan
        x = given - taken
        value = np.where((x > 0) & (x <= room), x * (ahead + x), 0)
        k = int(value.argmax())
        if value[k] > best:
            best, plan = int(value[k]), (int(bin_of[k]), pieces, (int(other[k]),) if swap else ())

    seen: set[int] = set()
    for i in own:
        x = int(length[i])
        if x not in seen:
            seen.add(x)
            weigh(x, (i,), 0, False)
            weigh(x, (i,), length[other], True)
    if len(own) <= PAIRS_OF:
        pairs: set[int] = set()
        for k, i in enumerate(own):
            for j in own[k + 1 :]:
                x = int(length[i] + length[j])
                if x not in pairs:
                    pairs.add(x)
                    weigh(x, (i, j), length[other], True)
    return plan


def pack(lengths: list[int], size: int) -> list[list[int]]:
    """Bins of indices of ``lengths``, each at most ``size`` in total."""
    return improve(best_fit(lengths, size), lengths, size)


def pieces(docs: DataFrame, vocabulary: str, end_id: int, size: int, id_col: str = "doc_id", text_col: str = "text", known: int = PIECES_KNOWN) -> DataFrame:
    """(id, piece, start, length, ids_crc32) of every piece of every document; ``known`` trades a worker's memory for time."""
    final = np.array([end_id], "<u4").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(vocabulary, known).encode
        for batch in (whole.slice(k, 500) for whole in batches for k in range(0, len(whole), 500)):
            rows: list[tuple] = []
            source: list[int] = []
            for at_row, (doc_id, got) in enumerate(zip(batch.column(0).to_pylist(), encode(batch.column(1).to_pylist()))):
                ids = got + final
                for k, at in enumerate(range(0, len(ids), 4 * size)):
                    part = ids[at : at + 4 * size]
                    rows.append((doc_id, k, at // 4, len(part) // 4, zlib.crc32(part)))
                    source.append(at_row)
            columns = list(zip(*rows)) or [[]] * 5
            places = [batch.column(k).take(pa.array(source, pa.int64())) for k in range(2, batch.num_columns)]
            yield pa.RecordBatch.from_arrays([pa.array(columns[0], pa.int64()), pa.array(columns[1], pa.int32()), *(pa.array(c, pa.int64()) for c in columns[2:]), *places], ["id", "piece", "start", "length", "ids_crc32", *PLACE[: len(places)]])

    places = [F.col(c).cast("long").alias(c) for c in PLACE if c in docs.columns]
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"), *places)
    schema = "id long, piece int, start long, length long, ids_crc32 long" + (", place_file long, place_row long" if places else "")
    return rows.mapInArrow(lean(run, vocabulary=True), schema).withColumnRenamed("id", id_col)


def packed(docs: DataFrame, vocabulary: str, end_id: int = 1, size: int = 4096, group: int = GROUP, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Pieces with their sequence_id and offset in it.

    Null texts are empty texts and hold the end id alone. Rows with equal or null
    ids are pieces like any other. An empty table gives no rows. Columns beside
    id and text are ignored.
    """
    ship(docs.sparkSession)
    cut = settle(pieces(docs, vocabulary, end_id, size, id_col, text_col), "pieces").withColumn("row", F.monotonically_increasing_id())
    whole = cut.where(F.col("length") >= size).select("*", (-F.col("row") - 1).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    loose = cut.where(F.col("length") < size)
    groups = max(1, -(-loose.count() // group))

    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("row", ignore_index=True)
        lengths = rows["length"].tolist()
        sequence, offset = np.zeros(len(rows), np.int64), np.zeros(len(rows), np.int64)
        for number, members in enumerate(pack(lengths, size)):
            at = 0
            for i in members:
                sequence[i], offset[i] = key[0] * (1 << 32) + number, at
                at += lengths[i]
        return rows.drop(columns="group").assign(sequence_id=sequence, offset=offset)

    schema = f"`{id_col}` long, piece int, start long, length long, ids_crc32 long, row long, sequence_id long, offset long"
    dealt = loose.withColumn("group", F.pmod(F.xxhash64("row"), F.lit(groups)))
    together = dealt.groupBy("group").applyInPandas(run, schema)
    return together.unionByName(whole).drop("row")


def with_places(docs: DataFrame) -> DataFrame:
    """``docs``, as read from files that were written in order, with ``PLACE``."""
    number = F.regexp_extract(F.col("_metadata.file_name"), r"^part-(\d+)", 1).cast("long")
    return docs.withColumns({PLACE[0]: number, PLACE[1]: F.col("_metadata.row_index")})


def packed_in_order(docs: DataFrame, vocabulary: str, end_id: int = 1, size: int = 4096, group: int = GROUP, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Like ``packed``, but sequences follow the order of ``PLACE``.

    About ``group`` neighbouring pieces are packed together; sequences are
    numbered group by group, and in a group by the mean place of their pieces.
    """
    ship(docs.sparkSession)
    cut = settle(pieces(docs, vocabulary, end_id, size, id_col, text_col, PIECES_KNOWN_IN_ORDER), "pieces").withColumn("part", F.floor(F.col("place_row") / TOGETHER).cast("long"))
    counts = cut.groupBy("place_file", "part").agg(F.count("*").alias("n"))
    before = Window.orderBy("place_file", "part").rowsBetween(Window.unboundedPreceding, -1)  # a row per TOGETHER documents
    at = counts.select("place_file", "part", F.floor(F.coalesce(F.sum("n").over(before), F.lit(0)) / group).cast("long").alias("group"))
    at = settle(at, "groups")
    dealt = cut.join(small(at, at.count()), ["place_file", "part"]).drop("part")

    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values([*PLACE, "piece", "start", id_col], ignore_index=True)
        lengths = rows["length"].tolist()
        sequence, offset = np.zeros(len(rows), np.int64), np.zeros(len(rows), np.int64)
        bins = [sorted(b) for b in pack(lengths, size)]
        for number, members in enumerate(sorted(bins, key=lambda b: (sum(b) / len(b), b))):
            at = 0
            for i in members:
                sequence[i], offset[i] = key[0] * (1 << 32) + number, at
                at += lengths[i]
        return rows.drop(columns=["group", *PLACE]).assign(sequence_id=sequence, offset=offset)

    return dealt.groupBy("group").applyInPandas(run, f"`{id_col}` long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
