"""Byte-level BPE over a corpus: every distinct pre-token is encoded once, wherever it stands.

1. Texts are cut into pre-tokens in blocks of some million characters. A block keeps the place of each pre-token as an
   index into the block's own words, compressed; each of its distinct words is a row.
2. One shuffle deals the words out by word (sorted, so that a word met in many blocks is encoded once) and the blocks'
   places by block.
3. The ids go back to the blocks in a second shuffle, the blocks' places stay where they are; texts are put together by
   position. Decoding looks ids up in the table of token bytes.

What is shuffled is a row per word and block, not per pre-token. Ranks are a fixed file (about 1 MB), broadcast once.

Defined results: a null or empty text has no ids; ids of rows may be null or repeated, a row stands for itself; a word that
the ranks can't express byte by byte raises an error; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
import uuid
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import plain_scan, shared_dir, text_of, tokenizer_path

#: Characters of text that a block holds about; a longer text is a block of its own.
BLOCK = 16_000_000


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


def merge(piece: bytes, ranks: dict[bytes, int]) -> list[int]:
    """Ids of one pre-token: the pair of neighbours with the lowest rank is joined until none has one; of equals the leftmost."""
    if (whole := ranks.get(piece)) is not None:
        return [whole]
    n = len(piece)
    if n > 64:
        return _merge_long(piece, ranks)
    cuts = list(range(n + 1))
    none = len(ranks) + 1
    scores = [ranks.get(piece[i : i + 2], none) for i in range(n - 1)]
    while scores:
        best = min(scores)
        if best == none:
            break
        i = scores.index(best)
        del cuts[i + 1], scores[i]
        if i < len(scores):
            scores[i] = ranks.get(piece[cuts[i] : cuts[i + 2]], none)
        if i:
            scores[i - 1] = ranks.get(piece[cuts[i - 1] : cuts[i + 1]], none)
    return [ranks[piece[a:b]] for a, b in zip(cuts, cuts[1:], strict=False)]


def _merge_long(piece: bytes, ranks: dict[bytes, int]) -> list[int]:
    """The same by a heap over linked parts: n log n steps for long runs of one class."""
    n = len(piece)
    end, before, alive = list(range(1, n + 1)), list(range(-1, n - 1)), [True] * n
    heap = [(r, i, i + 2) for i in range(n - 1) if (r := ranks.get(piece[i : i + 2])) is not None]
    heapq.heapify(heap)
    while heap:
        _, i, to = heapq.heappop(heap)
        if not alive[i] or end[i] >= n or end[end[i]] != to:
            continue
        gone = end[i]
        alive[gone] = False
        end[i] = to
        if to < n:
            before[to] = i
            if (r := ranks.get(piece[i : end[to]])) is not None:
                heapq.heappush(heap, (r, i, end[to]))
        if (j := before[i]) >= 0 and (r := ranks.get(piece[j:to])) is not None:
            heapq.heappush(heap, (r, j, to))
    out, i = [], 0
    while i < n:
        out.append(ranks[piece[i : end[i]]])
        i = end[i]
    return out


#: A word's row has its place in the block's list; a block's own row has the place -1 and its places as data.
SCHEMA = "block string, k string, at int, data binary"


def _pack(*arrays: np.ndarray) -> bytes:
    import zstandard

    head = np.array([len(arrays), *[a.nbytes for a in arrays]], np.int64)
    return zstandard.ZstdCompressor(3).compress(head.tobytes() + b"".join(a.tobytes() for a in arrays))


def _unpack(data: bytes) -> list[memoryview]:
    import zstandard

    raw = memoryview(zstandard.ZstdDecompressor().decompress(data))
    n = int(np.frombuffer(raw[:8], np.int64)[0])
    sizes = np.frombuffer(raw[8 : 8 * (n + 1)], np.int64)
    ends = 8 * (n + 1) + np.cumsum(sizes)
    return [raw[e - s : e] for e, s in zip(ends, sizes, strict=True)]


def _cut(pattern: str):
    """Blocks of texts to rows of SCHEMA."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import regex

        find = regex.compile(pattern).findall
        ids: list[int | None] = []
        words: dict[str, int] = {}
        places: list[np.ndarray] = []
        size = 0

        def block() -> Iterator[pa.RecordBatch]:
            lengths = np.array([len(p) for p in places], np.int64)
            flat = np.concatenate(places)
            # frequent words get small numbers, and numbers are kept byte by byte: high bytes are mostly 0, which compresses
            order = np.argsort(-np.bincount(flat, minlength=len(words)), kind="stable")
            number = np.empty(len(words), np.uint32)
            number[order] = np.arange(len(words), dtype=np.uint32)
            listed = list(words)
            texts = [listed[i] for i in order]
            id_null, id_value = np.array([i is None for i in ids]), np.array([i or 0 for i in ids], np.int64)
            payload = _pack(id_null, id_value, lengths, number[flat].view(np.uint8).reshape(-1, 4).T.copy())
            digest = hashlib.md5(payload)
            digest.update("\n".join(texts).encode("utf-8", "surrogatepass"))
            name = base64.b64encode(digest.digest()[:8]).decode()[:11]
            n = len(texts)
            for at in range(0, n, 20_000):
                part = texts[at : at + 20_000]
                yield _batch(part, [name] * len(part), range(at, at + len(part)), [None] * len(part))
            yield _batch([name], [name], [-1], [payload])

        for batch in batches:
            for i, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                found = find(text)
                ids.append(i)
                places.append(np.fromiter((words.setdefault(w, len(words)) for w in found), np.uint32, len(found)))
                size += len(text)
                if size >= BLOCK or len(ids) >= 50_000:
                    yield from block()
                    ids, words, places, size = [], {}, [], 0
        if ids:
            yield from block()

    return run


def _batch(k: list, block: list, at, data: list) -> pa.RecordBatch:
    return pa.record_batch([pa.array(block, pa.string()), pa.array(k, pa.string()), pa.array(at, pa.int32()), pa.array(data, pa.binary())], names=["block", "k", "at", "data"])


def _encode(ranks_file):
    """Words in order to the ids of each, once a word; what goes to one block is a row for each batch: places, numbers of ids, ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ranks = ranks_file.value
        last, ids = None, []
        for batch in batches:
            flat, counts = array("I"), array("I")
            for word in batch.column(1).to_pylist():
                if word != last:
                    last, ids = word, merge(word.encode("utf-8"), ranks)
                flat.extend(ids)
                counts.append(len(ids))
            flat, counts = np.array(flat, np.uint32), np.array(counts, np.uint32)
            first = np.cumsum(counts, dtype=np.int64) - counts
            at, coded = batch.column(2).to_numpy(), batch.column(0).dictionary_encode()
            block, blocks, packed = coded.indices.to_numpy(), coded.dictionary.to_pylist(), []
            order = np.lexsort((at, block))
            for own in np.split(order, np.flatnonzero(np.diff(block[order])) + 1) if len(order) else []:
                n = counts[own].astype(np.int64)
                pick = np.repeat(first[own], n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
                packed.append((blocks[block[own[0]]], _pack(np.diff(at[own], prepend=0).astype(np.uint32).view(np.uint8).reshape(-1, 4).T.copy(), counts[own].view(np.uint8).reshape(-1, 4).T.copy(), flat[pick].view(np.uint8).reshape(-1, 4).T.copy())))
            yield pa.record_batch([pa.array([x for x, _ in packed], pa.string()), pa.array([x for _, x in packed], pa.binary())], names=["word_block", "ids"])

    return run


def _numbers(planes: memoryview) -> np.ndarray:
    return np.frombuffer(planes, np.uint8).reshape(4, -1).T.copy().view(np.uint32).ravel()


def _join(ranks_file, full: bool):
    """A block's places and its words' ids to a row per text."""

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        table = ranks_file.table()
        ids, rows = [], []
        by_place: dict[int, list[int]] = {}
        for data in right.column("ids").to_pylist():
            at, n, flat = map(_numbers, _unpack(data))
            flat, at, ends = flat.tolist(), np.cumsum(at).tolist(), np.cumsum(n).tolist()
            for place, a, b in zip(at, [0, *ends], ends, strict=False):
                by_place[place] = flat[a:b]
        own = [by_place[i] for i in range(len(by_place))]
        counts = np.array([len(x) for x in own], np.int64)
        decimals = [",".join(map(str, x)) for x in own]
        texts = [b"".join([table[i] for i in x]) for x in own]
        for data in left.column("data").to_pylist():
            nulls, values, lengths, flat = _unpack(data)
            nulls, values, lengths = np.frombuffer(nulls, bool), np.frombuffer(values, np.int64), np.frombuffer(lengths, np.int64)
            places = _numbers(flat)
            if len(places) and int(places.max()) >= len(own):
                raise ValueError("a block's words are missing: the input changed while it was read")
            at = 0
            for null, i, length in zip(nulls.tolist(), values.tolist(), lengths.tolist(), strict=True):
                part = places[at : at + length]
                at += length
                listed = part.tolist()
                joined = ",".join([decimals[w] for w in listed])
                whole = b"".join([texts[w] for w in listed])
                rows.append((None if null else i, int(counts[part].sum()) if length else 0, hashlib.sha256(joined.encode()).hexdigest(), hashlib.sha256(whole).hexdigest()))
                if full:
                    ids.append((np.array([x for w in listed for x in own[w]], np.int32), whole))
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.string()]
        names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
        columns = [pa.array([r[j] for r in rows], t) for j, t in enumerate(kinds)]
        if full:
            columns += [pa.array([x for x, _ in ids], pa.list_(pa.int32())), pa.array([y for _, y in ids], pa.binary())]
            names += ["ids", "decoded"]
        return pa.table(columns, names=names)

    return run


class Ranks:
    """The broadcast rank file; a worker reads it once."""

    def __init__(self, spark, path: str):
        with open(path, "rb") as f:
            self._bytes = spark.sparkContext.broadcast(f.read())

    _kept: dict = {}

    @property
    def value(self) -> dict[bytes, int]:
        data = self._bytes.value
        key = (len(data), zlib.crc32(data[:4096]), zlib.crc32(data[-4096:]))
        if key not in Ranks._kept:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, data.splitlines())}
            Ranks._kept[key] = (ranks, {i: t for t, i in ranks.items()})
        return Ranks._kept[key][0]

    def table(self) -> dict[int, bytes]:
        """Token bytes by id."""
        self.value  # noqa: B018
        data = self._bytes.value
        return Ranks._kept[(len(data), zlib.crc32(data[:4096]), zlib.crc32(data[-4096:]))][1]


def byte_bpe(docs: DataFrame, ranks_path: str | None = None, pattern: str | None = None, id_col: str = "doc_id", text_col: str = "text", full: bool = False) -> DataFrame:
    """A row per text: doc_id, n_tokens, digests of its ids and of the bytes decoded from them; with `full`, the ids and those bytes too."""
    from terrain import _tokenizer_assets

    spark = docs.sparkSession
    ranks = Ranks(spark, ranks_path or tokenizer_path())
    texts = docs.select(docs[id_col].cast("long").alias("doc_id"), text_of(docs, text_col).alias("_t"))
    if not plain_scan(texts):
        # both sides below read the same blocks; files give them alike each time
        folder = f"{shared_dir(spark)}/bpe-{uuid.uuid4().hex}"
        texts.write.parquet(folder)
        texts = spark.read.parquet(folder)
    dealt = texts.mapInArrow(_cut(pattern or _tokenizer_assets.PATTERN), SCHEMA).repartition("k")
    # a filter that Spark can't push below the shuffle, so that both sides read the one shuffle
    place = F.col("at") + F.least(F.spark_partition_id(), F.lit(0))
    coded = dealt.where(place >= 0).sortWithinPartitions("k").mapInArrow(_encode(ranks), "word_block string, ids binary")
    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + (", ids array<int>, decoded binary" if full else "")
    return dealt.where(place < 0).groupBy("k").cogroup(coded.groupBy("word_block")).applyInArrow(_join(ranks, full), schema)
