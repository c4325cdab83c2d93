"""Exact substring dedup over bytes, by column-wise construction of the sorted suffixes of many pieces.

A byte goes if a LENGTH-byte string covers it that also starts earlier (smaller doc_id, or earlier in the document).

1. Each window of LENGTH bytes names an anchor: of its GRAM-byte strings the one of least hash, leftmost on a tie. Equal
   windows name equal anchors at equal offsets. The windows that share one anchor occurrence make a piece of text.
2. Anchors are counted by their hash. Those seen once hold no repeat. If all pieces at an anchor are equal, the smallest
   document owns it. Otherwise its distinct pieces (each of its smallest document) are compared:
3. pieces of one anchor come together, aligned at it, and one symbol per piece is inserted in each round, from the last
   column to the first: the order of the suffixes follows from the previous order and the symbols (a stable sort by the
   symbol before, as in the transform), and the common prefixes from range minima over the previous ones. Neighbours
   with LENGTH symbols in common are equal windows; the first document of each run owns it.
4. Anchors with very many distinct pieces are dealt over several tasks; their tasks' first windows are merged by 128-bit hash.

Rounds are bounded by the piece length, and a task holds one batch of pieces; the columns of a round stay in memory, where an
implementation on one machine would keep them in sequential files (a task must not depend on a local folder).

Defined results: a null text counts as empty; rows with a null id keep all bytes; rows of one id don't repeat each
other; an empty table gives an empty result; kept bytes need not be valid UTF-8, so they are binary; extra columns are
ignored. Equal pieces are settled by two hashes, 64 bits of the anchor and 61 of the whole piece, and are not compared byte by byte;
only distinct pieces of one anchor go through the columns.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dpset.llm.common import _POWERS, Block, Powers, arrow, blocks, mix, signed, slices, small_batches, span_hashes, stored, texts_of

LENGTH, GRAM = 100, 32
SPAN = LENGTH - GRAM + 1
COLUMNS = SPAN - 1 + LENGTH
#: Pieces compared at once, and distinct pieces of one anchor beyond which its pieces are dealt over several tasks.
BATCH, HOT_PIECES = 4096, 2048
#: What a piece is to a document: a repeat of an equal piece, the owner of equal pieces, a repeat or the owner of one of
#: several distinct pieces, or the owner where the anchor is dealt over tasks. Kept in the low bits of a piece's hash.
REPEAT, OWNER, DISTINCT_REPEAT, DISTINCT_OWNER, HOT_OWNER = range(5)


def rolling(values: np.ndarray, k: int, seed: int) -> np.ndarray:
    """Hashes of all k-byte strings in order."""
    n = len(values)
    up, down = _POWERS.setdefault(seed, Powers(seed)).get(n + 1)
    with np.errstate(over="ignore"):
        total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(values * up[:n])])
        return mix((total[k:] - total[:-k]) * down[: n - k + 1], seed)


class Pieces:
    """The pieces of a block: document, first and last window, anchor place, anchor hash, and a hash of the whole piece."""

    def __init__(self, block: Block) -> None:
        values = block.byte_values()
        n = len(values)
        self.values = values
        empty = np.zeros(0, dtype=np.int64)
        self.doc = self.first = self.last = self.at = empty
        self.key = self.whole = empty.astype(np.uint64)
        if n < LENGTH:
            return
        grams = rolling(values, GRAM, 3001)
        least = ((grams >> np.uint64(32)) << np.uint64(32)) | np.arange(len(grams), dtype=np.uint64)
        width = 1
        while 2 * width <= SPAN:
            least = np.minimum(least[:-width], least[width:])
            width *= 2
        if width < SPAN:
            least = np.minimum(least[: -(SPAN - width)], least[SPAN - width :])
        place = (least & np.uint64(0xFFFFFFFF)).astype(np.int64)
        # Windows that lie in one document.
        ok = np.zeros(len(place) + 1, dtype=np.int64)
        long = block.doc_ends - block.doc_starts >= LENGTH
        np.add.at(ok, block.doc_starts[long], 1)
        np.add.at(ok, block.doc_ends[long] - LENGTH + 1, -1)
        inside = np.cumsum(ok)[:-1] > 0
        change = np.concatenate([[True], (place[1:] != place[:-1]) | (inside[1:] != inside[:-1])])
        starts = np.flatnonzero(change)
        ends = np.append(starts[1:], len(place)) - 1
        own = inside[starts]
        self.first, self.last = starts[own], ends[own]
        self.at = place[self.first]
        self.doc = np.searchsorted(block.doc_starts, self.first, side="right") - 1
        self.key = grams[self.at]
        self.whole = mix(span_hashes(values, self.first, self.last + LENGTH, 3002) ^ mix(self.at - self.first, 5), 3003)


def coded(whole: np.ndarray, code: int) -> np.ndarray:
    return (signed(whole) & ~np.int64(7)) | np.int64(code)


def column_firsts(rows: np.ndarray, rank: np.ndarray) -> np.ndarray:
    """For each piece and each column where a LENGTH-symbol string starts: is it the first (least rank) of its equals?

    rows: pieces by columns, symbols 1 to 256, 0 outside the piece. One column is inserted per round, from the right.
    ``order`` holds the pieces by their suffix from this column on, ``common[i]`` what the i-th has in common with its predecessor.
    """
    m, width = rows.shape
    order, common = np.arange(m), np.zeros(m, dtype=np.int32)
    firsts = np.zeros((m, width), dtype=bool)
    index = np.arange(m)
    for c in range(width - 1, -1, -1):
        symbols = rows[order, c]
        turn = np.argsort(symbols, kind="stable")
        # Least common prefix between two old places, over a doubling table.
        table = [common]
        while 2 ** len(table) <= m:
            half = 2 ** (len(table) - 1)
            table.append(np.minimum(table[-1][:-half], table[-1][half:]))
        low, high = turn[:-1] + 1, turn[1:] + 1
        same = symbols[turn][1:] == symbols[turn][:-1]
        new = np.zeros(m, dtype=np.int32)
        level = np.frexp(np.maximum(high - low, 1))[1] - 1
        for k in np.unique(level[same]) if same.any() else ():
            pick = np.flatnonzero(same & (level == k))
            new[pick + 1] = 1 + np.minimum(table[k][low[pick]], table[k][high[pick] - 2**k])
        order, common = order[turn], new
        if c + LENGTH <= width:
            valid = (rows[order, c] > 0) & (rows[order, c + LENGTH - 1] > 0)
            starts = np.flatnonzero(common < LENGTH)
            least = np.minimum.reduceat(rank[order], starts)
            group = np.searchsorted(starts, index, side="right") - 1
            firsts[order, c] = valid & (rank[order] == least[group])
    return firsts


# -- Spark -----------------------------------------------------------------------------------------


def _emit_anchors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches):
        ids = batch["doc_id"].to_numpy(zero_copy_only=False)
        for block in blocks(texts_of(batch["text"])):
            p = Pieces(block)
            yield arrow({"anchor": (signed(p.key), pa.int64()), "whole": (coded(p.whole, 0), pa.int64()), "doc_id": (ids[np.array(block.rows)[p.doc]].astype(np.int64), pa.int64())})


def _known(batch: pa.RecordBatch) -> Iterator[tuple[Block, list[int], Pieces, np.ndarray, np.ndarray]]:
    """Blocks of the documents with shared pieces: block, rows, pieces, each piece's code (-1: not shared), and if it is the first of its equals in the document."""
    lists = batch["shared"]
    open_rows = [i for i in range(batch.num_rows) if lists[i].values is not None and len(lists[i].values)]
    if not open_rows:
        return
    for block in blocks(texts_of(batch["text"].take(pa.array(open_rows)))):
        p = Pieces(block)
        rows = [open_rows[r] for r in block.rows]
        code, first = np.full(len(p.doc), -1), np.zeros(len(p.doc), dtype=bool)
        edges = np.searchsorted(p.doc, np.arange(len(rows) + 1))
        bare = coded(p.whole, 0)
        for i, row in enumerate(rows):
            own = slice(edges[i], edges[i + 1])
            shared = np.sort(lists[row].values.to_numpy())
            if edges[i + 1] > edges[i]:
                at = np.minimum(np.searchsorted(shared, bare[own]), len(shared) - 1)
                code[own] = np.where(shared[at] & ~np.int64(7) == bare[own], shared[at] & 7, -1)
                _, once = np.unique(bare[own], return_index=True)
                first[edges[i] + once] = True
        yield block, rows, p, code, first


def _emit_pieces(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches):
        ids = batch["doc_id"].to_pylist()
        for block, rows, p, code, first in _known(batch):
            data = block.data.tobytes()
            pick = np.flatnonzero(((code == DISTINCT_OWNER) | (code == HOT_OWNER)) & first)
            yield arrow({
                "anchor": (signed(p.key[pick]), pa.int64()), "hot": (code[pick] == HOT_OWNER, pa.bool_()), "doc_id": ([ids[rows[d]] for d in p.doc[pick]], pa.int64()), "place": (p.at[pick] - block.doc_starts[p.doc[pick]], pa.int64()),
                "before": ((p.at - p.first)[pick], pa.int32()), "piece": ([data[p.first[i] : p.last[i] + LENGTH] for i in pick], pa.binary()),
            })


def _compare(batches: Iterator[pa.RecordBatch], hot: bool) -> Iterator[pa.RecordBatch]:
    """Pieces come sorted by anchor (and deal). Whole anchors make a batch; unequal anchors can't hold equal windows."""
    key, held = None, []

    def flush() -> pa.RecordBatch:
        rows = np.zeros((len(held), COLUMNS), dtype=np.uint16)
        for i, (_, _, before, piece) in enumerate(held):
            at = SPAN - 1 - before
            rows[i, at : at + len(piece)] = np.frombuffer(piece, np.uint8).astype(np.uint16) + 1
        by_place = sorted(range(len(held)), key=lambda i: held[i][:2])
        rank = np.empty(len(held), dtype=np.int64)
        rank[by_place] = np.arange(len(held))
        firsts = column_firsts(rows, rank)[:, :SPAN]
        if not hot:
            bits = np.packbits(firsts, axis=1)
            return arrow({"doc_id": ([h[0] for h in held], pa.int64()), "place": ([h[1] for h in held], pa.int64()), "firsts": ([b.tobytes() for b in bits], pa.binary())})
        piece, column = np.nonzero(firsts)
        flat = mix(rows.ravel().astype(np.uint64), 78)
        at = piece * COLUMNS + column
        h1, h2 = span_hashes(flat, at, at + LENGTH, 3004), span_hashes(flat, at, at + LENGTH, 3005)
        return arrow({"h1": (signed(h1), pa.int64()), "h2": (signed(h2), pa.int64()), "doc_id": ([held[i][0] for i in piece], pa.int64())})

    for batch in batches:
        for *k, doc_id, place, before, piece in zip(*[batch[c].to_pylist() for c in ("anchor", "deal", "doc_id", "place", "before", "piece")], strict=True):
            if k != key and len(held) >= BATCH // 4:
                yield flush()
                held = []
            key = k
            held.append((doc_id, place, before, piece))
    if held:
        yield flush()


def _cold_masks(lists: pa.Array, rows: list[int]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted places of the compared pieces of some rows, the row (its number in ``rows``) of each, and their masks."""
    owner, places, masks = [], [], []
    for i, row in enumerate(rows):
        found = lists[row].values
        if found is not None and len(found):
            places.append(found.field("place").to_numpy())
            masks += found.field("firsts").to_pylist()
            owner.append(np.full(len(found), i))
    if not owner:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros((0, SPAN), bool)
    owner, places = np.concatenate(owner), np.concatenate(places)
    order = np.lexsort((places, owner))
    bits = np.unpackbits(np.frombuffer(b"".join(masks), np.uint8).reshape(len(masks), -1), axis=1)[:, :SPAN].astype(bool)
    return places[order], owner[order], bits[order]


def _hot_gone(block: Block, p: Pieces, part: np.ndarray, owned: list) -> np.ndarray:
    """Windows of dealt pieces that go: all but the document's first window of each string that it owns."""
    n = p.last[part] - p.first[part] + 1
    windows = np.repeat(p.first[part] - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum())
    doc = np.repeat(p.doc[part], n)
    h1 = signed(span_hashes(mix(block.data.astype(np.uint64) + np.uint64(1), 78), windows, windows + LENGTH, 3004))
    order = np.lexsort((windows, h1, doc))
    first = np.ones(len(order), dtype=bool)
    first[1:] = (h1[order][1:] != h1[order][:-1]) | (doc[order][1:] != doc[order][:-1])
    stays = np.zeros(len(windows), dtype=bool)
    stays[order] = first
    for i in np.unique(doc):
        own = slice(*np.searchsorted(doc, [i, i + 1]))
        stays[own] &= np.isin(h1[own], owned[i].to_numpy()) if owned[i] is not None else False
    return windows[~stays]


def _finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    column = np.arange(SPAN)
    for batch in slices(batches):
        texts = texts_of(batch["text"])
        kept, n_spans = list(texts), [0] * len(texts)
        for block, rows, p, code, first in _known(batch):
            size = len(block.data) + 1
            whole_gone = (code == REPEAT) | (code == DISTINCT_REPEAT) | ((code > 0) & ~first)
            cover = np.bincount(p.first[whole_gone], minlength=size) - np.bincount(p.last[whole_gone] + LENGTH, minlength=size)
            part = np.flatnonzero((code == DISTINCT_OWNER) & first)
            if len(part):
                places, owner, bits = _cold_masks(batch["cold"], rows)
                wanted = p.at[part] - block.doc_starts[p.doc[part]]
                # (row, place) as one number: places are below the block's size.
                bits = bits[np.searchsorted(owner * size + places, p.doc[part] * size + wanted)]
                windows = p.at[part][:, None] + (column - (SPAN - 1))
                gone = windows[~bits & (windows >= p.first[part][:, None]) & (windows <= p.last[part][:, None])]
                cover += np.bincount(gone, minlength=size) - np.bincount(gone + LENGTH, minlength=size)
            part = np.flatnonzero((code == HOT_OWNER) & first)
            if len(part):
                gone = _hot_gone(block, p, part, [batch["hot"][row].values for row in rows])
                cover += np.bincount(gone, minlength=size) - np.bincount(gone + LENGTH, minlength=size)
            gone = np.cumsum(cover)[:-1] > 0
            for i, row in enumerate(rows):
                mask = gone[block.doc_starts[i] : block.doc_ends[i]]
                if mask.any():
                    kept[row] = block.data[block.doc_starts[i] : block.doc_ends[i]][~mask].tobytes()
                    n_spans[row] = int(mask[0]) + int(np.count_nonzero(mask[1:] & ~mask[:-1]))
        n = [len(t) for t in texts]
        yield arrow({"doc_id": batch["doc_id"], "n_bytes": (n, pa.int64()), "n_removed": ([a - len(b) for a, b in zip(n, kept, strict=True)], pa.int64()), "n_spans": (n_spans, pa.int64()), "kept": (kept, pa.binary())})


def remove_repeats(spark: SparkSession, docs: DataFrame, hot_pieces: int = HOT_PIECES) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept (bytes)."""
    small_batches(spark)
    rows = docs.select("doc_id", "text")
    found = rows.where("doc_id IS NOT NULL").mapInArrow(_emit_anchors, "anchor long, whole long, doc_id long")
    stats = found.groupBy("anchor").agg(F.count(F.lit(1)).alias("n"), F.min("whole").alias("a"), F.max("whole").alias("b"), F.min("doc_id").alias("least")).where("n > 1")
    stats = stored(stats.select("anchor", F.col("least"), (F.col("a") != F.col("b")).alias("distinct")), spark)
    # Rows of a hot anchor meet one row of the other side: adaptive execution splits them.
    shared = stored(found.join(stats, "anchor"), spark)
    owners = shared.where("distinct").groupBy("anchor", "whole").agg(F.min("doc_id").alias("owner"))
    owners = stored(owners, spark)
    deals = stored(owners.groupBy("anchor").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > hot_pieces).select("anchor", F.ceil(F.col("n") / hot_pieces).alias("deals")), spark)
    owners = stored(owners.join(deals, "anchor", "left"), spark)
    own = F.col("owner") == F.col("doc_id")
    same = shared.where("NOT distinct").select("doc_id", "whole", F.when(F.col("least") == F.col("doc_id"), OWNER).otherwise(REPEAT).alias("code"))
    differ = shared.where("distinct").join(owners.select("anchor", "whole", "owner", "deals"), ["anchor", "whole"]).select("doc_id", "whole", F.when(own & F.col("deals").isNotNull(), HOT_OWNER).when(own, DISTINCT_OWNER).otherwise(DISTINCT_REPEAT).alias("code"))
    # At most one entry for each piece of the document.
    per_doc = stored(same.unionByName(differ).groupBy("doc_id").agg(F.collect_set(F.col("whole") + F.col("code")).alias("shared")), spark)
    joined = rows.join(per_doc, "doc_id", "left")
    pieces = stored(joined.where("shared IS NOT NULL").select("doc_id", "text", "shared").mapInArrow(_emit_pieces, "anchor long, hot boolean, doc_id long, place long, before int, piece binary"), spark)
    columns = ["anchor", "deal", "doc_id", "place", "before", "piece"]
    cold = pieces.where("NOT hot").withColumn("deal", F.lit(0).cast("long")).select(*columns).repartition("anchor").sortWithinPartitions("anchor")
    cold = cold.mapInArrow(lambda b: _compare(b, False), "doc_id long, place long, firsts binary").groupBy("doc_id").agg(F.collect_list(F.struct("place", "firsts")).alias("cold"))
    hot = pieces.where("hot").join(deals, "anchor").withColumn("deal", F.pmod(F.xxhash64("doc_id"), "deals")).select(*columns).repartition("anchor", "deal").sortWithinPartitions("anchor", "deal")
    hot = hot.mapInArrow(lambda b: _compare(b, True), "h1 long, h2 long, doc_id long").groupBy("h1", "h2").agg(F.min("doc_id").alias("doc_id")).groupBy("doc_id").agg(F.collect_list("h1").alias("hot"))
    out = joined.join(stored(cold, spark), "doc_id", "left").join(stored(hot, spark), "doc_id", "left")
    return out.select("doc_id", "text", "shared", "cold", "hot").mapInArrow(_finish, "doc_id long, n_bytes long, n_removed long, n_spans long, kept binary")
