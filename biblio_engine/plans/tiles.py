"""All pairs of vectors beyond a threshold, in tiles: two blocks of vectors meet in one task, and only pairs that qualify leave it.

A block is one row of packed arrays.  Tiles are a product of the written blocks with
themselves, which Spark makes from the files: neither blocks nor candidates are shuffled.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .stored import in_slices, write, write_slices

#: Ids and entries of a block, entries that make a table be packed in slices, cells and products worked on at once.
IDS, ENTRIES, LARGE, CELLS = 16_384, 700_000, 4_000_000, 1_000_000
#: Groups of common tokens whose norms are told apart.
GROUPS = 256
#: What a bound may miss by rounding.
SLACK, ROUGH = 1e-8, 1e-5
BLOCK = "block int, ids binary, starts binary, codes binary, weights binary, ends binary, words binary"


def _packed(t: pa.Table) -> pa.RecordBatch:
    """One block: ids in order, the entries of each by token code, and the tokens of the codes."""
    words = pc.dictionary_encode(t["token"].cast(pa.large_string()).combine_chunks())
    words = words.combine_chunks() if isinstance(words, pa.ChunkedArray) else words
    ids, row = np.unique(t["id"].to_numpy(), return_inverse=True)
    codes = words.indices.to_numpy()
    order = np.argsort(row, kind="stable")
    ends = np.cumsum(pc.binary_length(words.dictionary.cast(pa.large_binary())).to_numpy())
    text = "".join(words.dictionary.to_pylist()).encode()
    starts = np.searchsorted(row[order], np.arange(len(ids) + 1))
    parts = (ids.astype("<i8"), starts.astype("<i8"), codes[order].astype("<i4"), t["w"].to_numpy()[order].astype("<f8"), ends.astype("<i8"))
    names = [f.split()[0] for f in BLOCK.split(", ")]
    values = [pa.array([t["block"][0].as_py()], pa.int32()), *[pa.array([p.tobytes()], pa.binary()) for p in parts], pa.array([text], pa.binary())]
    return pa.RecordBatch.from_arrays(values, names)


class Block:
    """ids; starts, codes and weights of their entries; the tokens of the codes."""

    def __init__(self, ids: bytes, starts: bytes, codes: bytes, weights: bytes, ends: bytes, words: bytes):
        self.ids, self.starts = np.frombuffer(ids, "<i8"), np.frombuffer(starts, "<i8")
        self.codes, self.weights = np.frombuffer(codes, "<i4"), np.frombuffer(weights, "<f8")
        offsets = np.concatenate([[0], np.frombuffer(ends, "<i8")])
        self.words = pa.LargeStringArray.from_buffers(len(offsets) - 1, pa.py_buffer(offsets.astype("<i8")), pa.py_buffer(words))


def _shared(block: Block, codes: np.ndarray, kept: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(row, start, code, weight) of a block's entries whose token both blocks hold."""
    row = np.repeat(np.arange(len(block.ids)), np.diff(block.starts))[kept]
    return row, np.searchsorted(row, np.arange(len(block.ids) + 1)), codes[kept], block.weights[kept]


def _norms(row: np.ndarray, codes: np.ndarray, weights: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Norms of each row's given entries: by group of tokens, and of all."""
    by = np.bincount(row * GROUPS + codes % GROUPS, weights * weights, n * GROUPS).reshape(n, GROUPS)
    return np.sqrt(by).astype("f4"), np.sqrt(by.sum(axis=1))


def _bound(x: np.ndarray, y: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """What the groups of rows i of x and j of y can add, pair by pair."""
    step = CELLS // GROUPS
    return np.concatenate([np.einsum("pg,pg->p", x[i[k : k + step]], y[j[k : k + step]]) for k in range(0, max(1, len(i)), step)])


def _spread(first: np.ndarray, count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Which range each item of the given ranges belongs to, and the items."""
    of = np.repeat(np.arange(len(count)), count)
    return of, np.arange(len(of)) - np.repeat(np.cumsum(count) - count, count) + first[of]


def met(a: Block, b: Block, theta: float, same: bool) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(row of a, row of b, score) of all pairs of dot product >= theta; of one block with itself, each pair once.

    Rare tokens are multiplied out; what the others can add is bounded by the norms of these
    parts, whole and then by group, and only pairs that stay open are looked up entry by entry.
    """
    here = pc.index_in(b.words, value_set=a.words).fill_null(-1).to_numpy()
    held = np.zeros(len(a.words), bool)
    held[here[here >= 0]] = True
    row_a, start_a, code_a, w_a = _shared(a, a.codes, held[a.codes])
    of_b = here[b.codes] if len(here) else b.codes
    row_b, start_b, code_b, w_b = _shared(b, of_b, of_b >= 0)
    if not len(code_a):
        return
    n_a, n_b, n = len(a.ids), len(b.ids), len(a.words)
    df_a, df_b = np.bincount(code_a, minlength=n), np.bincount(code_b, minlength=n)
    # The commonest tokens are left to the bound while they carry less than half of theta on the mean.
    common_first = np.argsort(-(df_a * df_b), kind="stable")
    mass = np.bincount(code_a, w_a * w_a, n) / n_a + np.bincount(code_b, w_b * w_b, n) / n_b
    left = np.zeros(n, bool)
    left[common_first[np.cumsum(mass[common_first]) < theta]] = True
    group_a, rest_a = _norms(row_a[left[code_a]], code_a[left[code_a]], w_a[left[code_a]], n_a)
    group_b, rest_b = _norms(row_b[left[code_b]], code_b[left[code_b]], w_b[left[code_b]], n_b)
    most = rest_b.max()
    some = ~left[code_b]
    by_code = np.argsort(code_b[some], kind="stable")
    post_row, post_w = row_b[some][by_code], w_b[some][by_code]
    df_b = np.bincount(code_b[some], minlength=n)
    post = np.cumsum(df_b) - df_b
    rare = ~left[code_a]
    q_row, q_code, q_w = row_a[rare], code_a[rare], w_a[rare]
    q_start = np.searchsorted(q_row, np.arange(n_a + 1))
    work = np.concatenate([[0], np.cumsum(df_b[q_code])])[q_start]  # products before each row
    dense = np.zeros(n)
    low = 0
    while low < n_a:
        high = max(low + 1, min(low + max(1, CELLS // n_b), int(np.searchsorted(work, work[low] + CELLS, "right")) - 1))
        e = slice(q_start[low], q_start[high])
        of, at = _spread(post[q_code[e]], df_b[q_code[e]])
        got = np.bincount((q_row[e] - low)[of] * n_b + post_row[at], q_w[e][of] * post_w[at], (high - low) * n_b)
        need = theta - SLACK - rest_a[low:high] * most
        i, j = np.nonzero(got.reshape(-1, n_b) >= need[:, None])
        open_ = (got[i * n_b + j] + rest_a[low + i] * rest_b[j] >= theta - SLACK) & (not same or j > low + i)
        i, j = i[open_], j[open_]
        open_ = got[i * n_b + j] + _bound(group_a, group_b, low + i, j) >= theta - ROUGH
        i, j = low + i[open_], j[open_]
        edges = np.searchsorted(i, np.arange(low, high + 1))
        for r in np.unique(i):
            js = j[edges[r - low] : edges[r - low + 1]]
            mine = slice(start_a[r], start_a[r + 1])
            dense[code_a[mine]] = w_a[mine]
            for k in range(0, len(js), 1024):
                some_j = js[k : k + 1024]
                of, at = _spread(start_b[some_j], start_b[some_j + 1] - start_b[some_j])
                score = np.bincount(of, dense[code_b[at]] * w_b[at], len(some_j))
                good = score >= theta - SLACK
                if good.any():
                    yield np.full(good.sum(), r), some_j[good], score[good]
            dense[code_a[mine]] = 0.0
        low = high


def blocks(vectors: DataFrame) -> tuple[DataFrame, int]:
    """The blocks of vectors (id, token, w), written, and how many; of many entries some ids after the others, so that their exchange stays small."""
    size = vectors.agg(F.count("*").alias("n"), F.approx_count_distinct("id").alias("ids")).first()
    n = max(1, -(-size.n // ENTRIES), -(-size.ids // IDS))
    rows = vectors.select(F.pmod(F.xxhash64("id"), F.lit(n)).cast("int").alias("block"), F.col("id").cast("long").alias("id"), "token", "w").filter("id is not null and token is not null")

    def part(k: int, of: int) -> DataFrame:
        chosen = rows.filter(F.col("block") % of == k) if of > 1 else rows
        return chosen.groupBy("block").applyInArrow(lambda t: pa.Table.from_batches([_packed(t)]), BLOCK)

    return write_slices(vectors.sparkSession, part, in_slices(size.n, LARGE)), n


def _one_by_one(df: DataFrame) -> DataFrame:
    """Written while rows go to Python one in a batch: a row of blocks is as large as a usual batch."""
    conf, name = df.sparkSession.conf, "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = conf.get(name)
    conf.set(name, "1")
    try:
        return write(df)
    finally:
        conf.set(name, before)


def pairs(vectors: DataFrame, theta: float) -> DataFrame:
    """(query, id, score), query < id: all pairs of vectors (id, token, w) of dot product >= theta, an id each once."""
    made, n = blocks(vectors)
    made = made.coalesce(n)  # a task a pair of blocks, however finely files are read
    parts = [f.split()[0] for f in BLOCK.split(", ")]
    a, b = (made.select(*[F.col(p).alias(f"{side}_{p}") for p in parts]) for side in "ab")
    tiles = a.join(b.hint("shuffle_replicate_nl"), F.col("a_block") <= F.col("b_block"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(batch.num_rows):
                one = {c: batch[c][k] for c in batch.schema.names}
                left, right = (Block(*[memoryview(one[f"{side}_{p}"].as_buffer()) for p in parts[1:]]) for side in "ab")
                for i, j, score in met(left, right, theta, one["a_block"] == one["b_block"]):
                    x, y = left.ids[i], right.ids[j]
                    yield pa.RecordBatch.from_arrays([pa.array(np.minimum(x, y)), pa.array(np.maximum(x, y)), pa.array(score)], ["query", "id", "score"])

    return _one_by_one(tiles.mapInArrow(run, "query long, id long, score double"))
