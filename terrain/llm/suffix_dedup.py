"""Removal of bytes in strings of `LENGTH` bytes that also start anywhere else in the corpus.

1. Anchors: of every string of LENGTH bytes, one place inside it is named by its content alone (`anchors`), so repeats meet at
   anchors of one hash. Anchors whose hash is found once are done with.
2. Occurrences of a hash with the same context (as far as a string of LENGTH bytes around the anchor can reach) are one
   context with a count, summed before they are shuffled; so copies and the insides of passages cost one row, however many they are.
3. The contexts of a hash meet in one task, in shards. Of each shard the Burrows-Wheeler transforms of what follows the
   anchors and, read backwards, of what precedes them are built, and the shards' transforms are merged by refining their
   interleave (`bwt`), without sorting suffixes again. The refinement also gives what neighbours share, and with it the
   repeated intervals of every depth: a string that starts l bytes before its anchor is repeated if contexts that share both the
   interval of depth l before the anchor and the one of the rest after it count two occurrences or more.
   A hash of more than `HOT` contexts isn't taken in one task: its contexts' strings are named and counted by partial sums.
4. What is found goes back to all occurrences of its context by a join whose hot keys Spark can split; strings are united to runs a
   document, and texts are cut.

Strings are judged on the input; hash equality of 64 bits stands for equality of an anchor's 256 bytes and of whole
contexts. Texts are shuffled only where the list of documents in question is too long to broadcast. Memory of a task:
some shards and `HOT` contexts of 288 bytes at most.

Defined results: a null or empty text loses nothing; ids may be null or repeated (rows alike in id and text are
occurrences each, and get equal results); other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .anchors import Anchored
from .bwt import Transform, merge_all
from .common import BROADCAST_ROWS, discard, settle, sized, text_of, written
from .hashing import Powers, chunks, mix, running, signed

LENGTH, ANCHOR = 400, 256
REACH = LENGTH - ANCHOR  # how far a string can stand out of its anchor on either side
SHARD = 8_192
#: Contexts of one hash that are taken in one task.
HOT = 4 * SHARD
#: What fills a context up beyond its text: a byte that no text has.
FILL = 255


def _anchors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Texts (doc_id, name, text) to their anchors (hash f, place) with names l and r of what is before and after."""
    powers = Powers()
    for batch in batches:
        for row, data, offsets in chunks(batch.column(2)):
            a = Anchored(data, offsets, powers, ANCHOR, REACH + 1)
            if not len(a.at):
                continue
            begin, end = offsets[a.doc], offsets[a.doc + 1]
            low, high = np.maximum(begin, a.at - REACH), np.minimum(end, a.at + LENGTH)
            rows = pa.array(a.doc + row)
            yield pa.record_batch(
                [pa.array(signed(a.hash)), pa.array(signed(a.name(low, a.at))), pa.array(signed(a.name(a.at + ANCHOR, high))), batch.column(0).take(rows), batch.column(1).take(rows), pa.array(a.pos.astype(np.int32))],
                names=["f", "l", "r", "doc_id", "name", "pos"],
            )


def _binary(rows: np.ndarray) -> pa.Array:
    n, width = rows.shape
    return pa.Array.from_buffers(pa.binary(), n, [None, pa.py_buffer(np.arange(n + 1, dtype=np.int32) * np.int32(width)), pa.py_buffer(np.ascontiguousarray(rows))])


def _contexts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Texts (text, wanted list of f, l, r, n, pos) to rows (f, l, r, n, before, after): bytes around each anchor, read away from it."""
    away = np.arange(REACH)
    for batch in batches:
        for row, data, offsets in chunks(batch.column(0)):
            lists = batch.column(1).slice(row, len(offsets) - 1)
            doc = np.repeat(np.arange(len(lists)), lists.value_lengths().to_numpy(zero_copy_only=False))
            f, left, right, n, pos = lists.flatten().flatten()
            at = offsets[doc] + pos.to_numpy(zero_copy_only=False)
            for i in range(0, len(at), 10_000):
                here, own = at[i : i + 10_000, None], doc[i : i + 10_000]
                back, on = here - 1 - away, here + ANCHOR + away
                before = np.where(back >= offsets[own, None], data[np.maximum(back, 0)], FILL).astype(np.uint8)
                after = np.where(on < offsets[own + 1, None], data[np.minimum(on, len(data) - 1)], FILL).astype(np.uint8)
                yield pa.record_batch([*(c.slice(i, len(own)) for c in (f, left, right, n)), _binary(before), _binary(after)], names=["f", "l", "r", "n", "before", "after"])


def _bytes(column: pa.ChunkedArray, width: int) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.uint8).reshape(-1, width)


def repeated_reach(f: np.ndarray, count: np.ndarray, before: np.ndarray, after: np.ndarray, shard: int = SHARD) -> tuple[np.ndarray, np.ndarray]:
    """Of contexts (hash; occurrences; bytes before, read backwards; bytes after), the largest and smallest l such that the string
    that starts l bytes before the anchor occurs twice or more; -1 where there is none."""
    n = len(f)
    top, low = np.full(n, -1), np.full(n, -1)
    if not n:
        return top, low
    name = f.astype(">u8").view(np.uint8).reshape(n, 8)
    sides = []
    for side in (before, after):
        strings = np.concatenate([name, side], 1)
        sides.append(merge_all([Transform.of(strings[i : i + shard], np.arange(i, min(n, i + shard))) for i in range(0, n, shard)]))
    has_before, has_after = (before != FILL).sum(1), (after != FILL).sum(1)
    for k in range(REACH + 1):
        key = sides[0].classes(8 + k) * np.int64(n + 1) + sides[1].classes(8 + REACH - k)
        order = np.argsort(key, kind="stable")
        fresh = np.concatenate([[True], key[order[1:]] != key[order[:-1]]])
        many = np.add.reduceat(count[order], np.flatnonzero(fresh)) > 1
        same = np.empty(n, bool)
        same[order] = many[np.cumsum(fresh) - 1]
        same &= (has_before >= k) & (has_after >= REACH - k)
        top[same] = k
        low[same & (low < 0)] = k
    return top, low


def _merged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Contexts in order of f to (f, l, r, top, low) of those with a repeated string; hashes are taken together up to some shards."""
    waiting: list[pa.Table] = []
    size = 0

    def flush(table: pa.Table) -> pa.RecordBatch:
        f = table.column("f").to_numpy().view(np.uint64)
        top, low = repeated_reach(f, table.column("n").to_numpy(), _bytes(table.column("before"), REACH), _bytes(table.column("after"), REACH), SHARD)
        found = np.flatnonzero(top >= 0)
        index = pa.array(found)
        return pa.record_batch([*(table.column(c).take(index).combine_chunks() for c in ("f", "l", "r")), pa.array(top[found].astype(np.int32)), pa.array(low[found].astype(np.int32))], names=["f", "l", "r", "top", "low"])

    for batch in batches:
        if not batch.num_rows:
            continue
        waiting.append(pa.Table.from_batches([batch]))
        size += batch.num_rows
        if size >= 4 * SHARD:
            table = pa.concat_tables(waiting)
            f = table.column("f").to_numpy()
            whole = int(np.searchsorted(f, f[-1]))  # the last hash may go on
            if whole:
                yield flush(table.slice(0, whole))
                waiting, size = [table.slice(whole)], table.num_rows - whole
    if size:
        yield flush(pa.concat_tables(waiting))


def _strings(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Contexts to a row (f, l, r, n, k, string) for each string of theirs: how far before the anchor it starts, and its name."""
    powers, ks = Powers(), np.arange(REACH + 1)
    for whole in batches:
        for i in range(0, whole.num_rows, 1_000):
            batch = whole.slice(i, 1_000)
            n = batch.num_rows
            before, after = (_bytes(batch.column(c), REACH) for c in (4, 5))
            f = batch.column(0).to_numpy().view(np.uint64)
            # a string's name: its anchor's hash and the names of what it has on either side
            parts = []
            for side in (before, after):
                sums, (_, down) = running(side.ravel(), powers), powers.get(side.size + 1)
                start = np.arange(n)[:, None] * REACH
                parts.append(mix((sums[start + ks] - sums[start]) * down[start] + ks.astype(np.uint64)))
            name = mix(mix(parts[0] + f[:, None]) ^ parts[1][:, ::-1])
            good = ((before != FILL).sum(1)[:, None] >= ks) & ((after != FILL).sum(1)[:, None] >= REACH - ks)
            row, k = np.nonzero(good)
            index = pa.array(row)
            yield pa.record_batch([*(batch.column(c).take(index) for c in range(4)), pa.array(k.astype(np.int32)), pa.array(signed(name[good]))], names=["f", "l", "r", "n", "k", "string"])


def _cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (doc_id, text, runs) to what is left of each text."""
    names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept", "text"]
    for whole in batches:
        for i in range(0, whole.num_rows, 1_000):
            batch = whole.slice(i, 1_000)
            n_bytes, n_removed, n_spans, digest, kept = [], [], [], [], []
            for text, spans in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                data, parts, at, removed, count = text.encode("utf-8", "surrogatepass"), [], 0, 0, 0
                end = -1
                for s, e in sorted((x["start"], x["end"]) for x in spans or ()):
                    if s > end:
                        count += 1
                    if s >= at:
                        parts.append(data[at:s])
                    removed += max(0, e - max(at, s))
                    at, end = max(at, e), max(end, e)
                parts.append(data[at:])
                left = b"".join(parts)
                n_bytes.append(len(data))
                n_removed.append(removed)
                n_spans.append(count)
                digest.append(hashlib.sha256(left).hexdigest())
                kept.append(left)
            counts = [pa.array(x, pa.int64()) for x in (n_bytes, n_removed, n_spans)]
            own = pa.array([x.decode("utf-8", "replace") for x in kept], pa.string())
            yield pa.record_batch([batch.column(0), *counts, pa.array(digest, pa.string()), pa.array(kept, pa.binary()), own], names=names)


def _united(runs: Column) -> Column:
    """Runs in order, with those that overlap or touch as one."""
    kind = "struct<start:int,end:int>"
    start = F.struct(F.lit(None).cast(kind).alias("last"), F.array().cast(f"array<{kind}>").alias("out"))

    def step(a: Column, x: Column) -> Column:
        joins = F.coalesce(x["start"] <= a["last"]["end"], F.lit(False))
        last = F.struct(F.when(joins, a["last"]["start"]).otherwise(x["start"]).alias("start"), F.greatest(x["end"], F.when(joins, a["last"]["end"])).alias("end"))
        done = F.when(joins | a["last"].isNull(), a["out"]).otherwise(F.concat(a["out"], F.array(a["last"])))
        return F.struct(last.alias("last"), done.alias("out"))

    return F.aggregate(runs, start, step, lambda a: F.concat(a["out"], F.filter(F.array(a["last"]), lambda x: x.isNotNull())))


def _reach_of_hot(contexts: DataFrame) -> DataFrame:
    """(f, l, r, top, low) by counting every string of the contexts by its name; no task gathers a hash or a string."""
    rows = written(contexts.mapInArrow(_strings, "f long, l long, r long, n long, k int, string long"))
    often = settle(rows.groupBy("string").agg(F.sum("n").alias("many")).where("many > 1").select("string"))
    return rows.join(sized(often), "string", "left_semi").groupBy("f", "l", "r").agg(F.max("k").alias("top"), F.min("k").alias("low"))


def repeated_runs(docs: DataFrame) -> DataFrame:
    """Of rows (doc_id, name, text) those with repeated strings: doc_id, name and runs, array of struct of start and end (bytes), in order."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    found = written(docs.where(F.octet_length("text") >= LENGTH).mapInArrow(_anchors, f"f long, l long, r long, doc_id {kind}, name long, pos int"))
    often = settle(found.groupBy("f").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("f"))
    places = written(found.join(sized(often), "f", "left_semi"))
    discard(found)
    kinds = written(places.groupBy("f", "l", "r").agg(F.count(F.lit(1)).alias("n"), F.min(F.struct("doc_id", "name", "pos")).alias("one")).select("f", "l", "r", "n", "one.*"))
    # each context is read in one of its documents; only texts that are read are shuffled to their lists
    wanted = written(kinds.groupBy("doc_id", "name").agg(F.collect_list(F.struct("f", "l", "r", "n", "pos")).alias("wanted")))
    side = wanted.select(F.col("doc_id").alias("_i"), F.col("name").alias("_n"), "wanted")
    on = F.col("doc_id").eqNullSafe(F.col("_i")) & (F.col("name") == F.col("_n"))
    texts = docs.join(sized(side.select("_i", "_n")), on, "left_semi").join(side, on).select("text", "wanted")
    contexts = texts.mapInArrow(_contexts, "f long, l long, r long, n long, before binary, after binary")
    hot = settle(kinds.groupBy("f").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > HOT).select("f"))
    few = contexts if hot.isEmpty() else contexts.join(sized(hot), "f", "left_anti")
    reach = few.repartition("f").sortWithinPartitions("f").mapInArrow(_merged, "f long, l long, r long, top int, low int")
    if few is not contexts:
        reach = reach.unionByName(_reach_of_hot(contexts.join(sized(hot), "f", "left_semi")))
    # rows alike in id and text are read alike
    reach = written(reach.distinct())
    each = places.join(reach, ["f", "l", "r"]).select("doc_id", "name", F.struct((F.col("pos") - F.col("top")).alias("start"), (F.col("pos") - F.col("low") + LENGTH).alias("end")).alias("run"))
    runs = settle(each.groupBy("doc_id", "name").agg(_united(F.array_sort(F.collect_set("run"))).alias("runs")))
    discard(places, kinds, wanted, reach)
    return runs


def suffix_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", full: bool = False) -> DataFrame:
    """A row per document: doc_id, n_bytes, n_removed, n_spans, kept_sha256; with `full`, what is kept as bytes and as text (in which
    U+FFFD stands for a character that a cut has parted)."""
    t = text_of(docs, text_col)
    rows = docs.select(docs[id_col].alias("doc_id"), F.xxhash64(t).alias("name"), t.alias("text"))
    grouped = repeated_runs(rows)
    side = grouped.select(F.col("doc_id").alias("_i"), F.col("name").alias("_n"), "runs")
    total = grouped.agg(F.coalesce(F.sum(F.size("runs")), F.lit(0)).alias("n")).first()["n"]
    side = F.broadcast(side) if total <= BROADCAST_ROWS else side
    joined = rows.join(side, F.col("doc_id").eqNullSafe(F.col("_i")) & (F.col("name") == F.col("_n")), "left").select("doc_id", "text", "runs")
    kind = docs.schema[id_col].dataType.simpleString()
    out = joined.mapInArrow(_cut, f"doc_id {kind}, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary, text string")
    return out if full else out.drop("kept", "text")
