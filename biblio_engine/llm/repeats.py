"""Suffix-array dedup: parts of a text covered by a long run that also starts elsewhere.

A ``Form`` says what a run is made of: bytes (``BYTES``: 400 of them), or words between
ASCII blanks, however these are spaced (``PASSAGES``: 50 of them).  Both are *units* below.

1. Every window of ``length`` units is filed under the least hash of its ``anchor``-unit
   parts.  Neighbouring windows mostly share that minimum's place: each run of them is
   a chunk, known by the minimum and two independent 64-bit digests.
2. A window that starts twice has both starts under one minimum; chunks whose
   minimum occurs once anywhere hold none and are done.
3. Of equal chunks one is kept, with their number; two or more are repeats whole.
   Windows of different chunks are equal only if the chunks also agree in the minimum
   with half of a window's other units on one side of it: chunks whose two such prints
   occur once are done as well.
4. The other chunks are dealt into shards by minimum, so that equal windows meet in
   one shard.  Each shard's text is written to a file in the task's own folder; windows
   of which three quarters, at a place that the text itself chooses, occur once there
   are done, and the stretches of the others are suffix-sorted by external induced
   sorting: neighbours in the suffix array whose common prefix covers a window are repeats.  A minimum whose chunks alone exceed
   a shard is not sorted: each of their windows is dealt out by its own prints (128
   bits), and those that meet are repeats.
5. The repeats of the chunks are laid back onto the documents and merged into
   spans, judged on the input as it was.

Matches never cross documents.  Defined results: null texts have no units; texts
shorter than ``length`` units keep all; repeated rows are repeats of each other; an
empty table gives no rows; a text of 2^30 bytes or more is not supported (Spark holds
none of 2^31).
"""

from __future__ import annotations

import hashlib
import os
import tempfile
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Table, load
from .induced import least_between, suffix_array
from .textnp import PIECE, _power, mixed, pieces, small_batches, table


@dataclass(frozen=True)
class Form:
    """Units in a row that make a repeat, units of an anchor, and whether units are words."""

    length: int
    anchor: int
    words: bool = False


BYTES, PASSAGES = Form(400, 64), Form(50, 8, True)
#: Bytes of chunks in a shard at most: a minimum with more is divided by the windows themselves. Shards are planned for two thirds, so that their dealing may be uneven.
SHARD = 3 << 20
KEY = ["k1", "k2"]
LOW = np.uint64(30)
CODES = np.random.default_rng(17).integers(0, 1 << 64, 256, np.uint64)
INSIDE = table("blank", False) > 0


def keyed(docs: DataFrame) -> DataFrame:
    """doc_id, the 128-bit key of the text, and the text."""
    text = F.coalesce("text", F.lit(""))
    return docs.select("doc_id", F.xxhash64(text).alias("k1"), F.xxhash64(F.lit(7), text, F.length(text)).alias("k2"), text.alias("text"))


def prefix_sums(values: np.ndarray) -> np.ndarray:
    """Prefix sums of a polynomial hash, modulo 2^64."""
    out = np.zeros(len(values) + 1, np.uint64)
    np.cumsum(values * _power(len(values) + 1)[0][: len(values)], out=out[1:])
    return out


def between(c: np.ndarray, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
    """Hashes of the ranges [start, stop), wherever they lie."""
    return (c[stop] - c[start]) * _power(len(c))[1][start]


def rolling(c: np.ndarray, width: int) -> np.ndarray:
    """Hashes of all windows of one width."""
    return mixed((c[width:] - c[:-width]) * _power(len(c))[1][: len(c) - width])


def word_places(data: np.ndarray, cuts: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """First and last + 1 byte of every word; words also end where ``cuts`` (offsets of texts) say."""
    inside = np.zeros(len(data) + 2, bool)
    inside[1:-1] = INSIDE[data]
    first, last = inside[1:] & ~inside[:-1], inside[:-1] & ~inside[1:]
    if cuts is not None:
        both = np.zeros(len(data) + 1, bool)
        both[cuts] = True
        both &= inside[1:] & inside[:-1]
        first, last = first | both, last | both
    return np.flatnonzero(first), np.flatnonzero(last)


@dataclass
class Units:
    """Of the units of some texts: two independent prefix sums, the texts' offsets, bytes [first, last) of words (None: bytes)."""

    c: np.ndarray
    e: np.ndarray
    at: np.ndarray
    first: np.ndarray | None = None
    last: np.ndarray | None = None


def units(data: np.ndarray, offsets: np.ndarray, form: Form) -> Units:
    c, e = prefix_sums(data.astype(np.uint64) + np.uint64(1)), prefix_sums(CODES[data])
    if not form.words:
        return Units(c, e, offsets)
    first, last = word_places(data, offsets)
    c, e = (prefix_sums(mixed(between(x, first, last) ^ (last - first).astype(np.uint64))) for x in (c, e))
    return Units(c, e, np.searchsorted(first, offsets), first, last)


def sliding_least(h: np.ndarray, width: int) -> np.ndarray:
    """The least of every ``width`` neighbours, from running minima of blocks in both directions."""
    n = len(h)
    padded = np.full(-(-n // width) * width, np.uint64(2**64 - 1))
    padded[:n] = h
    b = padded.reshape(-1, width)
    up = np.minimum.accumulate(b, axis=1).ravel()
    down = np.minimum.accumulate(b[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(down[: n - width + 1], up[width - 1 : n])


def chunk_rows(data: np.ndarray, offsets: np.ndarray, form: Form) -> tuple[np.ndarray, list[np.ndarray], np.ndarray, np.ndarray] | None:
    """Of all chunks of some texts: text number; start, windows (units), at, size (bytes), least, d1, d2, left, right; whether left and right exist."""
    u = units(data, offsets, form)
    length, anchor = form.length, form.anchor
    windows = np.maximum(np.diff(u.at) - length + 1, 0)
    some = np.flatnonzero(windows)
    if not len(some):
        return None
    mark = np.zeros(len(u.c), np.int8)
    mark[u.at[some]] = 1
    mark[u.at[some] + windows[some]] = -1
    h = rolling(u.c, anchor)
    # Of equal hashes the leftmost counts: the place is packed below 34 bits of the hash.
    m = sliding_least((h >> LOW << LOW) | np.arange(len(h), dtype=np.uint64), length - anchor + 1)
    places = np.flatnonzero(np.cumsum(mark, dtype=np.int8)[: len(m)])
    m = m[places]
    new = np.append(True, (m[1:] != m[:-1]) | (np.diff(places) > 1))
    nth = np.flatnonzero(new)
    begin, n = places[nth], np.diff(np.append(nth, len(places)))
    place = (m[nth] & ((np.uint64(1) << LOW) - np.uint64(1))).astype(np.int64)
    end = begin + n + length - 1
    row = np.searchsorted(u.at, begin, "right") - 1
    digests = [mixed(between(x, begin, end) ^ (end - begin).astype(np.uint64)) for x in (u.c, u.e)]
    half = (length - anchor + 1) // 2
    has_left, has_right = place - half >= u.at[row], place + anchor + half <= u.at[row + 1]
    left = mixed(between(u.c, np.maximum(place - half, 0), place + anchor) + np.uint64(1))
    right = mixed(between(u.c, place, np.minimum(place + anchor + half, len(u.c) - 1)) + np.uint64(2))
    from_byte, to_byte = (begin, end) if u.first is None else (u.first[begin], u.last[end - 1])
    cols = [begin - u.at[row], n, from_byte - offsets[row], to_byte - from_byte]
    return row, [*cols, *[x.view(np.int64) for x in (h[place], *digests, left, right)]], has_left, has_right


CHUNK = "k1 long, k2 long, start int, windows int, at int, size int, least long, d1 long, d2 long, left long, right long"


def chunks(texts: DataFrame, form: Form) -> DataFrame:
    """Every chunk of every text: CHUNK, its two prints null where the text does not reach so far."""
    small_batches(texts.sparkSession)
    names = [x.split()[0] for x in CHUNK.split(", ")]
    kinds = [pa.int32()] * 4 + [pa.int64()] * 5

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, _, data, offsets in pieces(batch.column(2)):
                if (got := chunk_rows(data, offsets, form)) is None:
                    continue
                rows, cols, *has = got
                known = [None] * 7 + [~x for x in has]
                rows = pa.array(rows + a, pa.int64())
                yield pa.RecordBatch.from_arrays([batch.column(0).take(rows), batch.column(1).take(rows), *[pa.array(x, t, mask=k) for x, t, k in zip(cols, kinds, known, strict=True)]], names)

    return texts.select(*KEY, "text").mapInArrow(run, CHUNK)


def repeated_windows(text: np.ndarray, begins: np.ndarray, stops: np.ndarray) -> np.ndarray:
    """True for the windows [begin, stop) of a shard's text, in order of begin, whose bytes are those of another."""
    out = np.zeros(len(begins), bool)
    if not len(begins):
        return out
    sa, common = suffix_array(text, int((stops - begins).max()))
    number = np.full(len(text), -1, np.int32)
    number[begins] = np.arange(len(begins), dtype=np.int32)
    of = number[sa]
    at = np.flatnonzero(of >= 0)
    of = of[at]
    if len(at) < 2:
        return out
    # The common prefix with the window before: the least over the suffixes between them.
    least = least_between(common, at)[1:]
    size = (stops - begins)[of]
    same = (least >= size[1:]) & (size[1:] == size[:-1])
    out[of[1:][same]] = True
    out[of[:-1][same]] = True
    return out


def spans_of(at: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Union of [i, i + length) over the ascending i."""
    if not len(at):
        return at, at
    new = np.append(True, at[1:] - at[:-1] > length)
    return at[new], at[np.append(new[1:], True)] + length


def shard_ranges(raw: np.ndarray, size: np.ndarray, form: Form) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Chunk number, from_unit and to_unit of the repeats in a shard: ``raw`` has its chunks, a zero byte after each."""
    ends = np.cumsum(size + 1) - 1
    if form.words:  # blanks between words become one, and one follows each chunk's last word: the byte before its zero
        blank = ~INSIDE[raw]
        blank[ends] = False
        keep = ~blank
        keep[1:] |= ~blank[:-1]
        raw = np.where(blank, np.uint8(32), raw)[keep]
        ends = np.cumsum(keep)[ends] - 1
    begins = np.append(0, ends[:-1] + 1)
    text = np.empty(len(raw) + 1, np.uint16)
    np.add(raw, 2, out=text[:-1], dtype=np.uint16)
    text[ends], text[-1] = 1, 0
    if form.words:
        first, last = word_places(raw, np.append(begins, len(raw)))
        outside = np.searchsorted(ends, first)  # words of each chunk; its zero byte reads as a word of its own or as a part of the last
        zero = first == ends[outside]
        first, last, outside = first[~zero], np.minimum(last, ends[outside])[~zero], outside[~zero]
        base = np.searchsorted(outside, np.arange(len(ends) + 1))
        n = np.diff(base) - form.length + 1
        unit = np.repeat(base[:-1], np.maximum(n, 0)) + ranges(np.maximum(n, 0))
        begin, stop = first[unit], last[unit + form.length - 1] + 1
        # One number lies between two chunks, so that their runs do not meet.
        unit += np.repeat(np.arange(len(ends)), np.maximum(n, 0))
        base = base[:-1] + np.arange(len(ends))
    else:
        base = begins
        n = np.maximum(ends - begins - form.length + 1, 0)
        unit = begin = np.repeat(begins, n) + ranges(n)
        stop = begin + form.length
    a, b = spans_of(unit[repeated_windows(text, begin, stop)], form.length)
    of = np.searchsorted(base, a, "right") - 1
    return of, a - base[of], b - base[of]


def hopeful(raw: np.ndarray, size: np.ndarray, form: Form) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Chunk number, first unit and bytes [from, to) of the stretches of a shard outside which no window has an equal one.

    A window is filed under the least hash of its parts of three quarters of its length. Equal windows
    have that part at the same place of them, so that the part of a repeat lies in two places of the shard.
    """
    at = np.append(0, np.cumsum(size + 1))
    length, part = form.length, form.length * 3 // 4
    runs, hashes, first = [], [], 0
    while first < len(size):
        last = max(first + 1, int(np.searchsorted(at, at[first] + PIECE, "right")) - 1)
        begin_byte, offsets = at[first], at[first : last + 1] - at[first]
        u = units(np.asarray(raw[begin_byte : at[last]]), offsets, form)
        windows = np.maximum(np.diff(u.at) - length, 0)  # the zero byte after each chunk is a unit of its own
        if windows.any():
            h = rolling(u.c, part)
            m = sliding_least((h >> LOW << LOW) | np.arange(len(h), dtype=np.uint64), length - part + 1)
            unit = np.repeat(u.at[:-1], windows) + ranges(windows)
            place = (m[unit] & ((np.uint64(1) << LOW) - np.uint64(1))).astype(np.int64)
            nth = np.flatnonzero(np.append(True, place[1:] != place[:-1]))
            begin, end = unit[nth], unit[np.append(nth[1:], len(unit)) - 1] + length
            row = np.searchsorted(u.at, begin, "right") - 1
            a, b = (begin, end) if u.first is None else (u.first[begin], u.last[end - 1])
            runs.append(np.stack([row + first, begin - u.at[row], end - u.at[row], a + begin_byte, b + begin_byte]))
            hashes.append(h[place[nth]])
        first = last
    if not runs:
        return (np.zeros(0, np.int64),) * 4
    _, same, n = np.unique(np.concatenate(hashes), return_inverse=True, return_counts=True)
    chunk, begin, end, a, b = np.concatenate(runs, 1)[:, n[same] > 1]
    new = np.append(True, (chunk[1:] != chunk[:-1]) | (begin[1:] > end[:-1]))[: len(chunk)]
    return chunk[new], begin[new], a[new], b[np.append(new[1:], True)[: len(chunk)]]


def ranges(n: np.ndarray) -> np.ndarray:
    """0, 1, ... n[0] - 1, 0, 1, ... n[1] - 1, and so on."""
    return np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)


def solve(shards: DataFrame, form: Form) -> DataFrame:
    """d1, d2 and a covered range of a chunk; input (shard, d1, d2, bytes) in order of shard, never a shard in memory as rows."""
    tail = b" \0" if form.words else b"\0"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def finish(file, keys: list, sizes: list) -> Iterator[pa.RecordBatch]:
            file.flush()
            raw = np.memmap(file.name, np.uint8, "r") if os.path.getsize(file.name) else np.zeros(0, np.uint8)
            chunk, first, begin, end = hopeful(raw, np.concatenate(sizes), form)
            if not len(chunk):
                return
            k = np.concatenate(keys, 1)[:, chunk]
            raw = np.frombuffer(b"".join([raw[i:j].tobytes() + tail for i, j in zip(begin.tolist(), end.tolist(), strict=True)]), np.uint8)
            of, a, b = shard_ranges(raw, end - begin + (len(tail) - 1), form)
            a, b = a + first[of], b + first[of]
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in (k[0][of], k[1][of], a, b)], ["d1", "d2", "from_unit", "to_unit"])

        shard, file, keys, sizes = None, None, [], []
        for batch in batches:
            number = batch.column(0).to_numpy()
            cuts = [0, *(np.flatnonzero(number[1:] != number[:-1]) + 1).tolist(), len(number)]
            for i, j in zip(cuts[:-1], cuts[1:], strict=True):
                if i == j:
                    continue
                if number[i] != shard:
                    if file is not None:
                        yield from finish(file, keys, sizes)
                        file.close()
                    shard, file, keys, sizes = number[i], tempfile.NamedTemporaryFile(), [], []
                part = batch.slice(i, j - i)
                for x in part.column(3):
                    file.write(x.as_buffer())
                    file.write(tail)
                keys.append(np.stack([part.column(1).to_numpy(), part.column(2).to_numpy()]))
                sizes.append(np.array([x.as_buffer().size + len(tail) - 1 for x in part.column(3)], np.int64))
        if file is not None:
            yield from finish(file, keys, sizes)
            file.close()

    return shards.mapInArrow(run, "d1 long, d2 long, from_unit long, to_unit long")


def fingerprints(cut: DataFrame, form: Form) -> DataFrame:
    """d1, d2, from_unit, f1, f2: two prints of every window of a chunk; input (d1, d2, bytes)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, batch.num_rows, 1024):
                some, row, parts = batch.slice(i, 1024), [], []
                for j, x in enumerate(some.column(2)):
                    data = np.frombuffer(x.as_buffer(), np.uint8)
                    u = units(data, np.array([0, len(data)]), form)
                    f = np.stack([rolling(c, form.length) for c in (u.c, u.e)]).view(np.int64)
                    row.append(np.full(f.shape[1], j))
                    parts.append(np.concatenate([np.arange(f.shape[1])[None], f]))
                rows = pa.array(np.concatenate(row), pa.int64())
                cols = np.concatenate(parts, 1)
                yield pa.RecordBatch.from_arrays([some.column(0).take(rows), some.column(1).take(rows), *[pa.array(c, pa.int64()) for c in cols]], ["d1", "d2", "from_unit", "f1", "f2"])

    return cut.mapInArrow(run, "d1 long, d2 long, from_unit long, f1 long, f2 long")


def meeting(cut: DataFrame, form: Form) -> DataFrame:
    """d1, d2 and a covered range of a chunk, for every window that occurs in two places."""
    prints = Table(fingerprints(cut, form))
    # Counted first, then joined: a window of very many places is no task's list.
    twice = Table(prints.df.groupBy("f1", "f2").agg(F.count("*").alias("c")).filter("c > 1").select("f1", "f2"))
    at = F.col("from_unit")
    found = prints.df.join(twice.df, ["f1", "f2"], "left_semi").select("d1", "d2", at)
    # Of a chunk's windows (fewer than ``length``) only the ends of each unbroken run are needed.
    w = Window.partitionBy("d1", "d2").orderBy("from_unit")
    run = found.withColumn("run", at - F.row_number().over(w))
    out = Table(run.groupBy("d1", "d2", "run").agg(F.min("from_unit").alias("from_unit"), (F.max("from_unit") + form.length).alias("to_unit")).drop("run"))
    prints.drop()
    twice.drop()
    return out.df


def repeats(docs: DataFrame, form: Form = BYTES) -> DataFrame:
    """Every distinct text that has repeats: k1, k2, spans (array of from_unit, to_unit; may touch or overlap)."""
    texts = keyed(docs)
    every = Table(chunks(texts, form))
    often = Table(every.df.groupBy("least").agg(F.count("*").alias("c")).filter("c > 1").select("least"))
    # A row for each chunk of each distinct text.
    here = Table(every.df.join(often.df, "least", "left_semi").groupBy(*every.df.columns).agg(F.count("*").alias("copies")))
    every.drop()
    often.drop()
    here = here.df
    source = F.min(F.struct(*KEY, "start", "windows", "at", "size", "least", "left", "right"))
    classes = Table(here.groupBy("d1", "d2").agg(source.alias("s"), F.sum("copies").alias("copies")).select("d1", "d2", "s.*", "copies")).df
    shared = classes.select(F.explode(F.array("left", "right")).alias("print")).filter("print is not null")
    shared = Table(shared.groupBy("print").agg(F.count("*").alias("c")).filter("c > 1").select("print", F.lit(True).alias("hit")))
    side = lambda c: shared.df.select(F.col("print").alias(c), F.col("hit").alias(f"{c}_hit"))
    near = classes.select("d1", "d2", *KEY, "at", "size", "least", "left", "right").join(side("left"), "left", "left").join(side("right"), "right", "left")
    near = Table(near.filter("left_hit or right_hit").select("d1", "d2", *KEY, "at", "size", "least"))
    shared.drop()
    heavy = Table(near.df.groupBy("least").agg(F.sum(F.col("size").cast("long")).alias("bytes")).filter(F.col("bytes") > SHARD).select("least", F.lit(True).alias("heavy"))).df
    any_heavy = not heavy.isEmpty()
    dealt = near.df.join(heavy, "least", "left").withColumn("heavy", F.coalesce("heavy", F.lit(False))) if any_heavy else near.df.withColumn("heavy", F.lit(False))
    total = dealt.filter(~F.col("heavy")).agg(F.sum(F.col("size").cast("long"))).first()[0] or 0
    n = max(1, -(-3 * total // (2 * SHARD)))
    number = F.when(F.col("heavy"), -1).otherwise(F.pmod(F.xxhash64("least"), F.lit(n)))
    wanted = Table(dealt.groupBy(*KEY).agg(F.collect_list(F.struct("d1", "d2", "at", "size", number.alias("shard"))).alias("parts")))
    near.drop()
    # A text of many rows is needed once; what is left of it before the shuffle is one row a task.
    cutting = texts.select(*KEY, "text").dropDuplicates(KEY).join(wanted.df, KEY).withColumn("raw", F.encode("text", "UTF-8")).withColumn("p", F.explode("parts"))
    cutting = cutting.select("p.shard", "p.d1", "p.d2", F.substring("raw", F.col("p.at") + 1, F.col("p.size")).alias("bytes"))
    parts = max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), n)
    if any_heavy:
        cutting = Table(cutting).df
        divided = meeting(cutting.filter("shard < 0").select("d1", "d2", "bytes"), form)
        cutting = cutting.filter("shard >= 0")
    found = solve(cutting.repartition(parts, "shard").sortWithinPartitions("shard", "d1", "d2"), form)
    found = found.unionByName(divided) if any_heavy else found
    whole = classes.filter("copies > 1").select("d1", "d2", F.lit(0).cast("long").alias("from_unit"), (F.col("windows") + (form.length - 1)).cast("long").alias("to_unit"))
    found = Table(found.unionByName(whole)).df
    wanted.drop()
    laid = here.select(*KEY, "start", "d1", "d2").join(found, ["d1", "d2"])
    span = F.struct((F.col("start") + F.col("from_unit")).alias("from_unit"), (F.col("start") + F.col("to_unit")).alias("to_unit"))
    return Table(laid.groupBy(*KEY).agg(F.collect_set(span).alias("spans"))).df


def merged(spans: pa.Array) -> list[tuple[int, int]]:
    """Maximal runs of a text's spans."""
    if not len(spans):
        return []
    a, b = (spans.field(i).to_numpy() for i in (0, 1))
    order = np.argsort(a, kind="stable")
    a, b = a[order], np.maximum.accumulate(b[order])
    new = np.append(True, a[1:] > b[:-1])
    return list(zip(a[new].tolist(), b[np.append(new[1:], True)].tolist(), strict=True))


def with_spans(docs: DataFrame, forms: tuple[Form, ...]) -> DataFrame:
    """All rows and columns of ``docs``, with their raw text bytes ``_raw`` and, for each form, its spans (null: none)."""
    text = F.coalesce("text", F.lit(""))
    rows = docs.withColumns({"_k1": F.xxhash64(text), "_k2": F.xxhash64(F.lit(7), text, F.length(text))})
    for i, form in enumerate(forms):
        found = repeats(docs, form).select(F.col("k1").alias("_k1"), F.col("k2").alias("_k2"), F.col("spans").alias(f"_spans{i}"))
        rows = rows.join(found, ["_k1", "_k2"], "left")
    # After the joins, so that a text is shuffled and sorted once and not also as bytes.
    return rows.select(*docs.columns, F.encode(text, "UTF-8").alias("_raw"), *[f"_spans{i}" for i in range(len(forms))])


def in_bytes(raw: np.ndarray, spans: pa.Scalar, form: Form) -> tuple[list[tuple[int, int]], int]:
    """A text's maximal repeated runs as byte ranges, and how many units they have."""
    runs = merged(spans.values) if spans.is_valid else []
    n = sum(b - a for a, b in runs)
    if form.words and runs:
        first, last = word_places(raw)
        runs = [(int(first[a]), int(last[b - 1])) for a, b in runs]
    return runs, n


def digests(docs: DataFrame, form: Form = BYTES, passages: Form = PASSAGES) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 by ``form``; n_passages, n_passage_words and has_passage by ``passages``."""
    rows = with_spans(docs.select("doc_id", "text"), (form, passages)).select("doc_id", "_raw", "_spans0", "_spans1")
    names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "n_passages", "n_passage_words", "has_passage"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out, kept = [], []
            for x, s, t in zip(*batch.columns[1:], strict=True):
                raw = np.frombuffer(x.as_buffer(), np.uint8)
                cuts, removed = in_bytes(raw, s, form)
                found, found_words = in_bytes(raw, t, passages)
                h, at, view = hashlib.sha256(), 0, memoryview(raw)
                for a, b in cuts:
                    h.update(view[at:a])
                    at = b
                h.update(view[at:])
                out.append((len(raw), removed, len(cuts), len(found), found_words))
                kept.append(h.hexdigest())
            n = np.array(out, np.int64).reshape(-1, 5).T
            yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(c) for c in n[:3]], pa.array(kept, pa.string()), *[pa.array(c) for c in n[3:]], pa.array(n[3] > 0)], names)

    return rows.mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, n_passages long, n_passage_words long, has_passage boolean")


def without_repeats(docs: DataFrame, forms: tuple[Form, ...] = (BYTES,)) -> DataFrame:
    """The documents with the repeated spans of all forms cut out (shrunk to whole characters); n_chars follows the text."""
    rows = with_spans(docs, forms)
    names = rows.columns
    at, raw_at, n = names.index("text"), names.index("_raw"), len(forms)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for t, x, *spans in zip(batch.column(at), batch.column(raw_at), *batch.columns[-n:], strict=True):
                if not any(s.is_valid for s in spans):
                    out.append(t.as_py())
                    continue
                raw, parts, done = x.as_py(), [], 0
                data = np.frombuffer(raw, np.uint8)
                for a, b in sorted(r for s, f in zip(spans, forms, strict=True) for r in in_bytes(data, s, f)[0]):
                    a = max(a, done)
                    while a < b and raw[a] & 0xC0 == 0x80:
                        a += 1
                    while b > a and b < len(raw) and raw[b] & 0xC0 == 0x80:
                        b -= 1
                    parts.append(raw[done:a])
                    done = max(b, done)
                out.append(b"".join([*parts, raw[done:]]).decode())
            cols = [*batch.columns[: -n - 1]]
            cols[at] = pa.array(out, batch.schema.field(at).type)
            yield pa.RecordBatch.from_arrays(cols, names[: -n - 1])

    left = rows.mapInArrow(run, docs.schema)
    return left.withColumn("n_chars", F.coalesce(F.length("text").cast("long"), F.col("n_chars"))).select(*docs.columns) if "n_chars" in docs.columns else left


def query(spark, sf_dir: str) -> DataFrame:
    return digests(load(spark, sf_dir, "documents"))
