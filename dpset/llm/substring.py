"""Substring dedup over words by recompression.

Symbols stand for runs of words: a round renames runs of one symbol, the others join pairs, where a coin of the left symbol shows heads and
one of the right symbol tails. Equal sequences of words get the same symbols inside; only symbols near their ends depend
on what stands outside.

1. Tokens. Up to LONGEST words, symbols are made while a text is read, named by a fingerprint of what they stand for. Each
   carries the interval of words that its making looked at. The whole document is a symbol too.
2. Rounds. In each, one aggregation over all documents makes the table of the new names: name, smallest and largest document, and
   whether all that bear it agree in a second fingerprint. A symbol of one document can't belong to a repeat: it is a cut.
   Between cuts, neighbours are joined to the pairs of the next round, so symbols grow over long repeats until nothing
   shared is left to join. Only cut sequences travel, and they shrink from round to round.
3. A shared symbol of WINDOW words or more verifies a repeat: in every document but its smallest one, all windows inside it go.
4. Other windows "see" the tokens whose interval lies inside them; which ones is a function of the window's words alone. If all of them are shared,
   the window is a candidate: its two exact hashes (128 bits) are grouped and the smallest document keeps it. The smallest document of a
   window is never settled by a symbol, hence always among the candidates.

Rows are told apart by doc_id and a hash of their text, so rows of one id keep their own symbols and windows.

Defined results: a null text counts as empty; texts of fewer than WINDOW words keep all; rows with a null id keep all; windows repeated only within a
document (or in rows of the same id) stay; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dpset.llm.common import arrow, blocks, drop_unread, mix, signed, slices, small_batches, span_hashes, stored, stored_at, texts_of
from dpset.operators.storage import removed

WINDOW, LEVELS, LONGEST, ROUNDS = 50, 7, 24, 12
_SEQUENCES = "rid long, doc_id long, names array<long>, checks array<int>, starts array<int>, sizes array<int>, fresh array<boolean>, gone array<int>"


def recompress(words: np.ndarray, first: np.ndarray, levels: int = LEVELS, longest: int = LONGEST) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Symbols of a block of documents: name, number of words, and the interval [low, high) of words each depends on.

    Symbols of more than ``longest`` words are not made by pairs. Words of different documents never meet; where a
    document ends, an interval reaches one word beyond from the start, since the same words may go on elsewhere.
    """
    doc = np.repeat(np.arange(len(first) - 1), np.diff(first))
    # Runs of one word: whether a word stands in a longer run depends on both neighbours.
    at = np.flatnonzero(np.concatenate([[True], (words[1:] != words[:-1]) | (doc[1:] != doc[:-1])])) if len(words) else np.zeros(0, dtype=np.int64)
    size = np.diff(np.append(at, len(words)))
    name = np.where(size > 1, mix(words[at] ^ mix(size, 3), 100), words[at])
    low, high, doc = at - 1, at + size + 1, doc[at]
    for level in range(levels):
        if len(name) < 2:
            break
        # Heads joins tails. A pair depends on its two symbols; one left alone also on the neighbour it might have joined.
        heads = (mix(name, 200 + level) >> np.uint64(63)).astype(bool)
        near = doc[1:] == doc[:-1]
        pair = heads[:-1] & ~heads[1:] & near & (size[1:] + size[:-1] <= longest)
        left, right = np.append(pair, False), np.concatenate([[False], pair])
        alone = ~left & ~right
        next_high = np.where(np.append(near, False), np.append(high[1:], 0), high)
        last_low = np.where(np.concatenate([[False], near]), np.concatenate([[0], low[:-1]]), low)
        low = np.where(alone & ~heads, np.minimum(low, last_low), low)
        high = np.where(alone & heads, np.maximum(high, next_high), high)
        own = np.flatnonzero(~right)
        joined, other = left[own], np.minimum(own + 1, len(name) - 1)
        high = np.where(joined, high[other], high[own])
        low, doc = low[own], doc[own]
        name = np.where(joined, mix(name[own] + mix(name[other], 7), 300 + level), name[own])
        size = np.where(joined, size[own] + size[other], size[own])
    return name, size, low, high


def checks_of(words: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A second fingerprint, of 32 bits."""
    return (span_hashes(words, starts, ends, 1003) >> np.uint64(32)).astype(np.uint32).view(np.int32)


def seen_tokens(words: np.ndarray, first: np.ndarray, window: int = WINDOW) -> tuple[np.ndarray, ...]:
    """Every window of a block: its first word and document; the block's tokens and their documents; and the range of tokens that each window sees."""
    n = np.diff(first)
    counts = np.maximum(n - window + 1, 0)
    doc = np.repeat(np.arange(len(n)), counts)
    begin = np.concatenate([[0], np.cumsum(counts)[:-1]])
    at = np.repeat(first[:-1] - begin, counts) + np.arange(counts.sum())
    name, size, low, high = recompress(words, first)
    name_doc = np.searchsorted(first, np.cumsum(size) - size, side="right") - 1
    # Intervals grow with the tokens, so those that a window sees are neighbours.
    from_, to = np.searchsorted(low, at, side="left"), np.searchsorted(high, at + window, side="right")
    return at, doc, name, name_doc, from_, np.maximum(from_, to)


def ragged(values: np.ndarray, counts: np.ndarray, kind: pa.DataType) -> pa.Array:
    """A list column from its values laid end to end."""
    offsets = pa.array(np.concatenate([[0], np.cumsum(counts)]).astype(np.int32))
    return pa.ListArray.from_arrays(offsets, pa.array(values, kind))


def flat(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Values of a list column laid end to end, and the row of each (a null list is empty)."""
    counts = pc.fill_null(pc.list_value_length(column), 0).to_numpy(zero_copy_only=False)
    return pc.list_flatten(column).to_numpy(zero_copy_only=False), np.repeat(np.arange(len(column)), counts)


def _parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The tokens of each document of WINDOW words or more, and the symbol of the whole document (of negative size)."""
    for batch in slices(batches):
        for block in blocks(texts_of(batch["text"])):
            words, _, _, first = block.words()
            name, size, _, _ = recompress(words, first)
            start = np.concatenate([[0], np.cumsum(size)[:-1]]).astype(np.int64) if len(size) else np.zeros(0, np.int64)
            own = np.flatnonzero(np.diff(first) >= WINDOW)
            if not len(own):
                continue
            edges = np.searchsorted(start, first)
            pick = np.concatenate([np.append(np.arange(edges[d], edges[d + 1]), -1) for d in own])
            counts = edges[own + 1] - edges[own] + 1
            whole, token = pick < 0, pick[pick >= 0]
            names, checks = np.empty(len(pick), np.uint64), np.empty(len(pick), np.int32)
            starts, sizes = np.zeros(len(pick), np.int32), np.empty(len(pick), np.int32)
            names[~whole], names[whole] = name[token], mix(span_hashes(words, first[own], first[own + 1], 1004), 403)
            checks[~whole], checks[whole] = checks_of(words, start[token], start[token] + size[token]), checks_of(words, first[own], first[own + 1])
            starts[~whole] = start[token] - np.repeat(first[own], counts - 1)
            sizes[~whole], sizes[whole] = size[token], first[own] - first[own + 1]
            rows = pa.array(np.array(block.rows)[own])
            yield arrow({
                **{c: batch[c].take(rows) for c in ("doc_id", "t1", "t2")}, "names": ragged(signed(names), counts, pa.int64()), "checks": ragged(checks, counts, pa.int32()), "starts": ragged(starts, counts, pa.int32()), "sizes": ragged(sizes, counts, pa.int32()),
            })


def _among(values: np.ndarray, rows: np.ndarray, others: np.ndarray, other_rows: np.ndarray, n_rows: int) -> np.ndarray:
    """Which (value, row) pairs occur among the others."""
    _, code = np.unique(np.concatenate([values, others]), return_inverse=True)
    code = code * n_rows + np.concatenate([rows, other_rows])
    return np.isin(code[: len(values)], code[len(values) :])


def _joined(batch: pa.RecordBatch, number: int, row: np.ndarray, names: np.ndarray, checks: np.ndarray, starts: np.ndarray, sizes: np.ndarray, gone: pa.Array) -> pa.RecordBatch:
    """The sequences of the next round: live symbols of the rows in order, neighbours joined to pairs by their coins."""
    n, names = batch.num_rows, names.view(np.uint64)
    # Neighbours: nothing was cut between them.
    near = (row[1:] == row[:-1]) & (starts[1:] == starts[:-1] + sizes[:-1]) if len(row) else np.zeros(0, bool)
    heads = (mix(names, 500 + number) >> np.uint64(63)).astype(bool)
    pair = heads[:-1] & ~heads[1:] & near
    joined = np.append(pair, False)[: len(row)]
    own = np.flatnonzero(~np.concatenate([[False], pair])[: len(row)])
    made, other = joined[own], np.minimum(own + 1, max(len(row) - 1, 0))
    name = np.where(made, mix(names[own] + mix(names[other], 7), 600 + number), names[own])
    wide = lambda c: c.view(np.uint32).astype(np.uint64)
    check = np.where(made, (mix(wide(checks[own]) + (wide(checks[other]) << np.uint64(32)), 8) >> np.uint64(32)).astype(np.uint32).view(np.int32), checks[own])
    size, counts = np.where(made, sizes[own] + sizes[other], sizes[own]), np.bincount(row[own], minlength=n)
    return arrow({
        "rid": batch["rid"], "doc_id": batch["doc_id"], "names": ragged(signed(name), counts, pa.int64()), "checks": ragged(check.astype(np.int32), counts, pa.int32()), "starts": ragged(starts[own].astype(np.int32), counts, pa.int32()),
        "sizes": ragged(size.astype(np.int32), counts, pa.int32()), "fresh": ragged(made, counts, pa.bool_()), "gone": gone,
    })


def _spans(row: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Bounds of symbols laid end to end, and their rows."""
    return np.stack([starts, starts + np.abs(sizes)], axis=1).reshape(-1), np.repeat(row, 2)


def _first_round(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows hold their shared symbols; what is missing between two of them is a cut."""
    for batch in slices(batches):
        column = batch["x"]
        row = np.repeat(np.arange(len(column)), pc.list_value_length(column).to_numpy(zero_copy_only=False))
        x = pc.list_flatten(column)
        starts, sizes, names, checks, owned = (x.field(c).to_numpy(zero_copy_only=False) for c in ("start", "size", "name", "check", "owned"))
        order = np.lexsort((starts, row))
        row, starts, sizes, names, checks, owned = (c[order] for c in (row, starts, sizes, names, checks, owned.astype(bool)))
        gone, gone_row = _spans(row[owned], starts[owned], sizes[owned])
        token = sizes > 0
        yield _joined(batch, 0, row[token], names[token], checks[token], starts[token], sizes[token], ragged(gone.astype(np.int32), np.bincount(gone_row, minlength=batch.num_rows), pa.int32()))


def _next_round(batches: Iterator[pa.RecordBatch], number: int) -> Iterator[pa.RecordBatch]:
    """Cut at the new symbols that one document holds alone, note what shared ones settle, and join pairs."""
    for batch in slices(batches):
        n = batch.num_rows
        names, row = flat(batch["names"])
        checks, starts, sizes, fresh = (flat(batch[c])[0] for c in ("checks", "starts", "sizes", "fresh"))
        fresh = fresh.astype(bool)
        live = ~fresh | _among(names, row, *flat(batch["live"]), n)
        settled = live & fresh & (sizes >= WINDOW) & _among(names, row, *flat(batch["owned"]), n)
        old, old_row = flat(batch["gone"])
        spans, span_row = _spans(row[settled], starts[settled], sizes[settled])
        gone_row = np.concatenate([old_row, span_row])
        order = np.argsort(gone_row, kind="stable")
        gone = ragged(np.concatenate([old, spans])[order].astype(np.int32), np.bincount(gone_row, minlength=n), pa.int32())
        yield _joined(batch, number, row[live], names[live], checks[live], starts[live], sizes[live], gone)


def _candidates(batch: pa.RecordBatch):
    """Blocks of documents, with their rows, words, first words, windows (first word and document), which windows are candidates, and the words that are settled.

    A window that sees no token (inside a long run of one word) is a candidate.
    """
    lists, spans = batch["live"], batch["gone"]
    open_rows = np.flatnonzero(pc.is_valid(batch["doc_id"]).to_numpy(zero_copy_only=False)).tolist()
    if not open_rows:
        return
    for block in blocks(texts_of(batch["text"].take(pa.array(open_rows)))):
        words, _, _, first = block.words()
        at, doc, name, name_row, from_, to = seen_tokens(words, first)
        rows = [open_rows[r] for r in block.rows]
        live, live_row = flat(lists.take(pa.array(rows)))
        starts = first[:-1]
        dead = np.concatenate([[0], np.cumsum(~_among(signed(name), name_row, live, live_row, len(rows)))])
        candidate = dead[to] == dead[from_]
        gone, gone_row = flat(spans.take(pa.array(rows)))
        low, high = gone[0::2] + starts[gone_row[0::2]], gone[1::2] + starts[gone_row[0::2]]
        reach = np.zeros(first[-1] + 1, dtype=np.int64)
        np.maximum.at(reach, low, high)
        reach = np.maximum.accumulate(reach)
        candidate &= reach[at] < at + WINDOW
        yield block, rows, words, first, at, doc, candidate, reach[:-1] > np.arange(first[-1])


def _window_hashes(words: np.ndarray, at: np.ndarray, seed: int) -> np.ndarray:
    return signed(span_hashes(words, at, at + WINDOW, seed))


def _emit_windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches):
        ids = batch["doc_id"].to_pylist()
        for _, rows, words, _, at, doc, chosen, _ in _candidates(batch):
            own = np.array([ids[r] for r in rows], dtype=np.int64)[doc[chosen]]
            yield arrow({"h1": (_window_hashes(words, at[chosen], 1001), pa.int64()), "h2": (_window_hashes(words, at[chosen], 1002), pa.int64()), "doc_id": (own, pa.int64())})


def _finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches):
        kept = [text.split() for text in texts_of(batch["text"])]
        n_words = [len(x) for x in kept]
        for _, rows, words, first, at, doc, chosen, settled in _candidates(batch):
            at, doc = at[chosen], doc[chosen]
            firsts, firsts_row = flat(batch["firsts"].take(pa.array(rows)))
            gone = at[~_among(_window_hashes(words, at, 1001), doc, firsts, firsts_row, len(rows))]
            cover = np.bincount(gone, minlength=len(settled) + 1) - np.bincount(gone + WINDOW, minlength=len(settled) + 1)
            stays = (np.cumsum(cover)[: len(settled)] == 0) & ~settled
            for i, row in enumerate(rows):
                mask = stays[first[i] : first[i + 1]]
                if not mask.all():
                    kept[row] = [kept[row][k] for k in np.flatnonzero(mask).tolist()]
        yield arrow({"doc_id": batch["doc_id"], "n_words": (n_words, pa.int64()), "n_removed": ([n - len(k) for n, k in zip(n_words, kept, strict=True)], pa.int64()), "text": pa.array([b" ".join(k) for k in kept], pa.binary()).cast(pa.string())})


def named(occurs: DataFrame, checked: bool) -> DataFrame:
    """The name table of a round: name and owner (its smallest document) of the symbols that two documents or more hold.

    ``checked``: a name that stands for two symbols has no owner, so it settles nothing.
    """
    one = [(F.min("check") == F.max("check")).alias("one")] if checked else []
    names = occurs.groupBy("name").agg(F.min("doc_id").alias("least"), F.max("doc_id").alias("most"), *one).where("least < most")
    return names.select("name", F.when(F.col("one"), F.col("least")).alias("owner") if checked else F.lit(None).cast("long").alias("owner"))


def shared_tokens(base: DataFrame, keep: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """rid, doc_id, x: the tokens and whole documents that several documents hold, by place. Tokens settle nothing (but long runs of one word), so their fingerprints wait for their pairs."""
    columns = {"names": "name", "checks": "check", "starts": "start", "sizes": "size"}
    occurs = base.select("rid", "doc_id", F.explode(F.arrays_zip(*columns)).alias("x")).select("rid", "doc_id", *[F.col(f"x.{k}").alias(v) for k, v in columns.items()])
    short = occurs.where(F.abs("size") < WINDOW)
    long = occurs.where(F.abs("size") >= WINDOW)
    # A hot name's rows meet one row of the table: adaptive execution splits them.
    found = short.join(keep(named(short, False)), "name").unionByName(long.join(keep(named(long, True)), "name"))
    entry = F.struct("start", "size", "name", "check", F.coalesce(F.col("owner") < F.col("doc_id"), F.lit(False)).alias("owned"))
    return keep(found.groupBy("rid", "doc_id").agg(F.collect_list(entry).alias("x")))  # at most one entry for each token of the document


def told(sequences: DataFrame, keep: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """Where the new symbols of a round that are shared stand: rid, live, owned (those of a smaller document)."""
    new = F.filter(F.arrays_zip("names", "checks", "fresh"), lambda x: x["fresh"])
    occurs = sequences.select("rid", "doc_id", F.explode(new).alias("x")).select("rid", "doc_id", F.col("x.names").alias("name"), F.col("x.checks").alias("check"))
    found = occurs.join(keep(named(occurs, True)), "name")
    return found.groupBy("rid").agg(F.collect_set("name").alias("live"), F.collect_set(F.when(F.col("owner") < F.col("doc_id"), F.col("name"))).alias("owned"))


def shared_symbols(spark: SparkSession, rows: DataFrame, rounds: int = ROUNDS) -> DataFrame:
    """doc_id, t1, t2, live (tokens that several documents hold), gone (bounds of the runs of words that shared symbols settle)."""
    tokens = rows.mapInArrow(_parse, "doc_id long, t1 long, t2 long, names array<long>, checks array<int>, starts array<int>, sizes array<int>")
    folders = []

    def keep(df: DataFrame) -> DataFrame:
        df, folder = stored_at(df, spark)
        folders.append(folder)
        return df

    base, folder = stored_at(tokens.withColumn("rid", F.monotonically_increasing_id()), spark)
    first = shared_tokens(base, keep)
    # Repeated rows are one here.
    one = keep(base.groupBy("doc_id", "t1", "t2").agg(F.min("rid").alias("rid")))
    removed(spark, folder)
    drop_unread(spark)
    sequences = keep(first.mapInArrow(_first_round, _SEQUENCES))
    settled = []
    for number in range(1, rounds + 1):
        # Rows without a new pair are finished; the others go into the next round.
        going = F.exists("fresh", lambda x: x)
        settled.append(sequences.where((F.size("gone") > 0) & ~going).select("rid", "gone"))
        sequences = sequences.where(going)
        if number == rounds or sequences.isEmpty():
            break
        met = sequences.join(told(sequences, keep), "rid", "left")
        sequences = keep(met.mapInArrow(lambda b, k=number: _next_round(b, k), _SEQUENCES))
    gone = sequences.where(F.size("gone") > 0).select("rid", "gone")
    for more in settled:
        gone = gone.unionByName(more)
    live = first.select("rid", F.transform("x", lambda x: x["name"]).alias("live"))
    out = stored(one.join(live, "rid").join(gone, "rid", "left").select("doc_id", "t1", "t2", "live", "gone"), spark)
    for folder in folders:  # all that is asked of the rounds is in the result
        removed(spark, folder)
    drop_unread(spark)
    return out


def remove_repeats(spark: SparkSession, docs: DataFrame) -> DataFrame:
    """doc_id, n_words, n_removed, text (kept words joined by blanks)."""
    small_batches(spark)
    rows = docs.select("doc_id", "text", F.xxhash64("text").alias("t1"), F.xxhash64(F.lit("second"), "text").alias("t2"))
    joined = rows.join(shared_symbols(spark, rows.where("doc_id IS NOT NULL")), ["doc_id", "t1", "t2"], "left").select("doc_id", "text", "live", "gone")
    # One plan, and no filter on one of its branches: the shuffled texts serve the windows and the result.
    windows = joined.mapInArrow(_emit_windows, "h1 long, h2 long, doc_id long")
    firsts = windows.groupBy("h1", "h2").agg(F.min("doc_id").alias("doc_id")).groupBy("doc_id").agg(F.collect_list("h1").alias("firsts"))
    return joined.join(firsts, "doc_id", "left").select("doc_id", "text", "live", "gone", "firsts").mapInArrow(_finish, "doc_id long, n_words long, n_removed long, text string")
