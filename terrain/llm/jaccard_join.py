"""Similarity join of documents by the Jaccard similarity of their 5-word shingles, exact at the threshold.

Grouped prefix join. All orders of shingles agree on one global order: sets of a similarity of t or more share a
shingle among the first n - ceil(t n) + 1 of each. Documents of identical prefixes and size are one group, which is dealt out
and filtered as one.

1. One pass over the texts names each document's set and its prefix. The order is by hash; shingles that many documents hold in
   their prefixes go to its end (and with them all shingles that their holders share), so that a passage in a third of all
   documents makes no candidates. Any order is exact: this list (at most `FREQUENT` entries, broadcast) only saves work.
2. Documents are collapsed to groups, by the size and the names of the final prefixes. Groups' prefixes are dealt out by shingle;
   groups that meet in a bucket are streamed in order: the first is the bucket's head, and only buckets of two or more are kept.
   Pairs of a group and its buckets' heads are filtered by their sizes and the places of the shared shingles.
3. Pairs are expanded: every member of a group is verified against the first member of two heads of its buckets, and against the
   first of its own group (members of equal sets once); linked documents are joined to components. Members of buckets whose
   components still differ are bounded by what their prefixes share and compared with the other component's documents, part by
   part. Thousands of near copies of one text thus cost a few comparisons each instead of all pairs, and no link between
   components is lost.

Sets are fetched for candidates alone. Defined results: words are runs of anything but ASCII white space after A-Z became
a-z; fewer than 5 words make one shingle of all; a null or empty text has an empty set and links with nothing; rows of a null id
count shingles but have no component; rows of one id are one node of the component that any of their sets joins;
other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import discard, sized, text_of, written
from .graph import components
from .hashing import Powers, chunks, distinct_sorted, mix, shingles, signed

#: Classes that may hold a shingle in their prefixes before it counts as frequent; entries of the list of frequent ones at most.
HOT, FREQUENT = 48, 500_000
#: Prefix shingles that a part of a component holds about when others are compared with it.
PART = 200_000
#: Sets that are sent to one part of a head, and parts that one list of a set's receivers names, about.
SENT, LISTED = 250, 250
#: How far around a frequent shingle of a text others are counted, too.
NEAR = 24


def _least(n: np.ndarray, percent: int) -> np.ndarray:
    """ceil(percent % of n)."""
    return -(-(n * percent) // 100)


def _names(h: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit names of each text's set."""
    out = []
    for salt in (np.uint64(0x51ED270B7A14C0DE), np.uint64(0xC2B2AE3D27D4EB4F)):
        total = np.concatenate([[np.uint64(0)], np.cumsum(mix(h ^ salt), dtype=np.uint64)])
        out.append(mix(total[first[1:]] - total[first[:-1]] + np.diff(first).astype(np.uint64)))
    return out[0], out[1]


def _documents(width: int, percent: int):
    """Rows (doc_id, text, row) to doc_id, row, n, key and check (names of the set) and the prefix by hash; of the copies within a
    stretch that have an id, one has it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        powers = Powers()
        for batch in batches:
            for at, data, offsets in chunks(batch.column(1)):
                h, first = distinct_sorted(*shingles(data, offsets, powers, width))
                key, check = _names(h, first)
                n = np.diff(first)
                ids = batch.column(0).slice(at, len(n))
                named = np.flatnonzero(ids.is_valid().to_numpy(zero_copy_only=False))
                size = np.zeros(len(n), np.int64)
                one = named[np.unique(key[named], return_index=True)[1]]
                size[one] = _prefix(n[one], percent)
                places = np.concatenate([[0], np.cumsum(size)])
                flat = h[np.repeat(first[:-1], size) + np.arange(places[-1]) - np.repeat(places[:-1], size)]
                prefix = pa.ListArray.from_arrays(pa.array(places.astype(np.int32)), pa.array(signed(flat)))
                yield pa.record_batch([ids, batch.column(2).slice(at, len(n)), pa.array(n), pa.array(signed(key)), pa.array(signed(check)), prefix], names=["doc_id", "row", "n", "key", "check", "prefix"])

    return run


def _prefix(n: np.ndarray, percent: int) -> np.ndarray:
    return np.where(n > 0, n - _least(n, percent) + 1, 0)


def _in(sorted_values: np.ndarray, h: np.ndarray) -> np.ndarray:
    if not len(sorted_values):
        return np.zeros(len(h), bool)
    return sorted_values[np.minimum(np.searchsorted(sorted_values, h), len(sorted_values) - 1)] == h


def _around(width: int, frequent):
    """Texts to the shingles (token) within NEAR places of a frequent one, each once a text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        powers, late = Powers(), frequent.value
        for batch in batches:
            for _, data, offsets in chunks(batch.column(1)):
                h, first = shingles(data, offsets, powers, width)
                hot = np.concatenate([[0], np.cumsum(_in(late, h))])
                doc = np.repeat(np.arange(len(first) - 1), np.diff(first))
                here = np.arange(len(h))
                low, high = np.maximum(first[doc], here - NEAR), np.minimum(first[doc + 1], here + NEAR + 1)
                near = hot[high] > hot[low]
                tokens, owner = h[near], doc[near]
                once = np.lexsort((tokens, owner))
                tokens, owner = tokens[once], owner[once]
                fresh = np.ones(len(tokens), bool)
                fresh[1:] = (tokens[1:] != tokens[:-1]) | (owner[1:] != owner[:-1])
                yield pa.record_batch([pa.array(signed(tokens[fresh]))], names=["token"])

    return run


def _reordered(width: int, percent: int, frequent):
    """Texts to rows (doc_id, n, prefix) with frequent shingles last."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        powers, late = Powers(), frequent.value
        for batch in batches:
            for at, data, offsets in chunks(batch.column(1)):
                h, first = distinct_sorted(*shingles(data, offsets, powers, width))
                n = np.diff(first)
                size = _prefix(n, percent)
                is_late = _in(late, h)
                tokens = [np.zeros(0, np.uint64)]
                for d in range(len(n)):
                    own, flag = h[first[d] : first[d + 1]], is_late[first[d] : first[d + 1]]
                    tokens.append(np.concatenate([own[~flag], own[flag]])[: size[d]] if flag.any() else own[: size[d]])
                places = np.concatenate([[0], np.cumsum(size)]).astype(np.int32)
                prefix = pa.ListArray.from_arrays(pa.array(places), pa.array(signed(np.concatenate(tokens))))
                yield pa.record_batch([batch.column(0).slice(at, len(n)), pa.array(n), prefix], names=["doc_id", "n", "prefix"])

    return run


def _buckets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (token, doc_id, n, pos) in order of token and doc_id to those of buckets of two or more, each with the bucket's head."""
    token = key = head = None
    unwritten = False  # the head of the bucket that earlier batches end in has no second member so far
    for batch in batches:
        cols = [batch.column(i).to_numpy(zero_copy_only=False) for i in range(4)]
        t, k = cols[0], cols[1]
        if not len(t):
            continue
        new_token = np.ones(len(t), bool)
        new_token[1:] = t[1:] != t[:-1]
        new_token[0] = token is None or t[0] != token
        new_key = np.ones(len(t), bool)
        new_key[1:] = new_token[1:] | (k[1:] != k[:-1])
        new_key[0] = new_token[0] or k[0] != key
        # the head of each row's bucket: the row where its token began, here or in an earlier batch
        begin = np.maximum.accumulate(np.where(new_token, np.arange(len(t)), -1))
        carried = head
        heads = [np.where(begin >= 0, c[np.maximum(begin, 0)], carried[i + 1] if carried is not None else 0) for i, c in enumerate(cols[1:])]
        member = new_key & ~new_token
        # a head is written once its bucket has a second member
        second = np.zeros(len(t), bool)
        bucket = np.cumsum(new_token)
        rows = np.flatnonzero(member)
        if len(rows):
            _, firsts = np.unique(bucket[rows], return_index=True)
            second[rows[firsts]] = True
        lead = np.flatnonzero(second)
        if not unwritten:
            lead = lead[begin[lead] >= 0]
        pick = np.concatenate([lead, rows])
        is_head = np.concatenate([np.ones(len(lead), bool), np.zeros(len(rows), bool)])
        own = [np.where(is_head, heads[i][pick], cols[i + 1][pick]) for i in range(3)]
        if len(pick):
            yield pa.record_batch(
                [pa.array(t[pick]), pa.array(own[0]), pa.array(own[1]), pa.array(own[2].astype(np.int32)), pa.array(heads[0][pick]), pa.array(heads[1][pick]), pa.array(heads[2][pick].astype(np.int32))],
                names=["token", "doc_id", "n", "pos", "head", "head_n", "head_pos"],
            )
        last = begin[-1]
        if last >= 0:
            head = (t[last], k[last], cols[2][last], cols[3][last])
            unwritten = not member[last:].any()
        elif member.any():
            unwritten = False
        token, key = t[-1], k[-1]


def _sent(width: int):
    """Texts with `to` (struct of node, part and role) to rows (node, part, role, doc_id, members): role 0 is the node's own set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        powers = Powers()
        for batch in batches:
            to = batch.column(2).to_pylist()
            for at, data, offsets in chunks(batch.column(1)):
                h, first = distinct_sorted(*shingles(data, offsets, powers, width))
                ids = batch.column(0).slice(at, len(offsets) - 1).to_pylist()
                rows = [(x["node"], x["part"], x["role"], ids[d], h[first[d] : first[d + 1]].tobytes()) for d in range(len(ids)) for x in to[at + d]]
                for i in range(0, len(rows), 500):
                    node, part, role, doc, members = zip(*rows[i : i + 500], strict=True)
                    yield pa.record_batch([pa.array(node, pa.int64()), pa.array(part, pa.int32()), pa.array(role, pa.int32()), pa.array(doc, pa.int64()), pa.array(members, pa.binary())], names=["node", "part", "role", "doc_id", "members"])

    return run


def _compared(percent: int):
    """Rows of _sent() in order of (node, part, role) to verified pairs: each text of role 1 with those of role 0 of its node's part."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, own, ids = None, [], []
        flat = first = sizes = None
        for batch in batches:
            a, b = [], []
            for node, part, role, doc, members in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if (node, part) != now:
                    now, own, ids, flat = (node, part), [], [], None
                x = np.frombuffer(members, np.uint64)
                if role == 0:
                    if len(x):
                        own.append(x)
                        ids.append(doc)
                    continue
                if not own or not len(x):
                    continue
                if flat is None:
                    flat, sizes = np.concatenate(own), np.array([len(y) for y in own])
                    first = np.cumsum(sizes) - sizes
                shared = np.add.reduceat(x[np.minimum(np.searchsorted(x, flat), len(x) - 1)] == flat, first, dtype=np.int64)
                for i in np.flatnonzero(100 * shared >= percent * (sizes + len(x) - shared)).tolist():
                    a.append(ids[i])
                    b.append(doc)
            yield pa.record_batch([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

    return run


def _bounded(percent: int):
    """Rows (node, part, role, doc_id, n, tokens) in order of node, part and role to pairs (a of role 0, b of role 1) of one
    part that share enough of their prefixes: at most what follows one of the prefixes comes to it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, own = None, []
        flat = first = ids = sizes = None
        for batch in batches:
            a, b = [], []
            for node, part, role, doc, n, tokens in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if (node, part) != now:
                    now, own, flat = (node, part), [], None
                if role == 0:
                    own.append((doc, n, np.array(tokens, np.int64)))
                    continue
                if not own:
                    continue
                if flat is None:
                    flat, ids, sizes = np.concatenate([t for _, _, t in own]), np.array([d for d, _, _ in own]), np.array([m for _, m, _ in own])
                    first = np.cumsum([len(t) for _, _, t in own]) - [len(t) for _, _, t in own]
                x = np.array(tokens, np.int64)
                shared = np.add.reduceat(x[np.minimum(np.searchsorted(x, flat), len(x) - 1)] == flat, first, dtype=np.int64)
                need = -(-(sizes + n) * percent // (100 + percent))
                rest = np.maximum(_least(sizes, percent), -(-n * percent // 100)) - 1
                fits = (shared > 0) & (100 * np.minimum(sizes, n) >= percent * np.maximum(sizes, n)) & (shared + rest >= need)
                found = ids[fits].tolist()
                a += found
                b += [doc] * len(found)
            yield pa.record_batch([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

    return run


def _to(node: Column, part: Column, role: int) -> Column:
    return F.struct(node.cast("long").alias("node"), part.cast("int").alias("part"), F.lit(role).alias("role")).alias("to")


class JaccardJoin:
    """The join of one table; percent is the threshold in hundredths.

    A node is a document, named by its id. Where rows of one id hold different sets, that name stands for more than one set, so
    the whole join names rows by a hash of id and text instead, and `components` gives links their ids once all are found.
    """

    def __init__(self, docs: DataFrame, percent: int = 80, width: int = 5, id_col: str = "doc_id", text_col: str = "text") -> None:
        self.spark: SparkSession = docs.sparkSession
        self.tables: list[DataFrame] = []
        self.percent, self.width = percent, width
        given = docs.select(docs[id_col].cast("long").alias("doc_id"), text_of(docs, text_col).alias("_t"))
        given = given.withColumn("row", F.when(F.col("doc_id").isNotNull(), F.xxhash64("doc_id", "_t")))
        self.documents = written(given.mapInArrow(_documents(width, percent), "doc_id long, row long, n long, key long, check long, prefix array<long>"))
        own = self.documents.where("n > 0 and doc_id is not null")
        #: Whether rows of one id hold different sets.
        self.by_row = not own.groupBy("doc_id").agg(F.min("key").alias("k0"), F.max("key").alias("k1")).where("k0 <> k1").isEmpty()
        node = F.col("row" if self.by_row else "doc_id").alias("doc_id")
        self.texts = given.select(node, "_t")
        self.prefixes = own.select(node, "n", "key", "check", "prefix")
        sets = self.prefixes.select("doc_id", "key", "check")
        # written, so that a class of very many copies is joined as a skewed key and not kept in one task
        classes = self._written(sets.groupBy("key", "check").agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("m")).where("m > 1").drop("m"))
        #: Documents of equal sets, tied to the first of them.
        self.ties = self._written(sets.join(classes, ["key", "check"]).where("doc_id <> rep").select("doc_id", "rep").distinct())

    def _written(self, df: DataFrame) -> DataFrame:
        """A table that is removed once the components are known."""
        self.tables.append(written(df))
        return self.tables[-1]

    def _common(self, tokens: DataFrame) -> np.ndarray:
        """Tokens that many rows hold; the most frequent ones if they are too many to broadcast."""
        rows = tokens.groupBy("token").count().where(F.col("count") >= HOT).orderBy(F.desc("count"), "token").limit(FREQUENT).select("token").toPandas()
        return np.sort(rows["token"].to_numpy(np.int64).view(np.uint64))

    def _holders(self, tokens: np.ndarray) -> DataFrame:
        """Texts of documents whose prefix holds one of the tokens."""
        listed = self.spark.createDataFrame(pa.table({"token": pa.array(tokens.view(np.int64))}))
        ids = self.prefixes.select("doc_id", F.explode("prefix").alias("token")).join(F.broadcast(listed), "token", "left_semi").select("doc_id").distinct()
        return ids

    def _texts(self, ids: DataFrame) -> DataFrame:
        own = sized(ids.withColumnRenamed("doc_id", "_id"))
        return self.texts.join(own, F.col("doc_id") == F.col("_id"), "left_semi")

    def ranked(self) -> DataFrame:
        """(doc_id, n, prefix) in the order that has frequent shingles last; of the copies of a set, one or some."""
        own = self.prefixes.select("doc_id", "n", "prefix").where(F.size("prefix") > 0)
        hot = self._common(own.select(F.explode("prefix").alias("token")))
        if not len(hot):
            return own
        send = self.spark.sparkContext.broadcast
        touched = self._written(self._holders(hot))
        hot = np.union1d(hot, self._common(self._texts(touched).mapInArrow(_around(self.width, send(hot)), "token long")))[:FREQUENT]
        changed = self._written(self._holders(hot))
        again = self._written(self._texts(changed).mapInArrow(_reordered(self.width, self.percent, send(hot)), "doc_id long, n long, prefix array<long>"))
        return own.join(sized(changed), "doc_id", "left_anti").unionByName(again)

    def grouped(self, ranked: DataFrame) -> DataFrame:
        """(doc_id, head) of documents whose group (same size, same prefix) has a smaller first document."""
        own = ranked.select("doc_id", "n", F.xxhash64("prefix").alias("p"), F.hash("prefix").alias("q"))
        # written, so that a large group is joined as a skewed key and not kept in one task
        heads = self._written(own.groupBy("n", "p", "q").agg(F.min("doc_id").alias("head"), F.max("doc_id").alias("last")).where("head < last").drop("last"))
        return self._written(own.join(heads, ["n", "p", "q"]).where("doc_id <> head").select("doc_id", "head").distinct())

    def buckets(self, ranked: DataFrame, members: DataFrame) -> DataFrame:
        """Rows (token, doc_id, n, pos) of the prefixes of groups (by their first documents) in buckets of two or more, with the bucket's head."""
        rows = ranked.join(sized(members.select("doc_id")), "doc_id", "left_anti").select("doc_id", "n", F.posexplode("prefix").alias("pos", "token"))
        dealt = rows.select("token", "doc_id", "n", "pos").repartition("token").sortWithinPartitions("token", "doc_id")
        return self._written(dealt.mapInArrow(_buckets, "token long, doc_id long, n long, pos int, head long, head_n long, head_pos int"))

    def _possible(self, a, b, pos_a, pos_b):
        """Sizes that allow the similarity, and places that leave enough after the first shingle shared."""
        need = F.ceil((a + b) * self.percent / F.lit(100 + self.percent) - 1e-9)
        return (100 * F.least(a, b) >= self.percent * F.greatest(a, b)) & (1 + F.least(a - pos_a - 1, b - pos_b - 1) >= need)

    def _reps(self, pairs: DataFrame) -> DataFrame:
        """Pairs (a, b) of documents as distinct pairs of the first documents of their sets."""
        ties = self.ties.groupBy("doc_id").agg(F.min("rep").alias("rep"))
        for c in ("a", "b"):
            pairs = pairs.join(ties.select(F.col("doc_id").alias(c), F.col("rep").alias(f"r_{c}")), c, "left").withColumn(c, F.coalesce(f"r_{c}", c)).drop(f"r_{c}")
        return pairs.where("a <> b").select("a", "b").distinct()

    def _verified(self, sends: DataFrame) -> DataFrame:
        """Of what is sent (doc_id, to: struct of node, part, role), the pairs (a, b) of one part whose whole sets are similar enough."""
        lists = self._written(sends.groupBy("doc_id").agg(F.floor(F.count(F.lit(1)) / LISTED).cast("int").alias("lists")).where("lists > 0"))
        part = F.pmod(F.xxhash64("to"), F.coalesce("lists", F.lit(0)) + 1).alias("list")
        sends = sends.join(sized(lists), "doc_id", "left").groupBy("doc_id", part).agg(F.collect_list("to").alias("to"))
        sends = self._written(sends.select(F.col("doc_id").alias("_id"), "to"))
        sent = self.texts.join(sized(sends, 300_000), F.col("doc_id") == F.col("_id")).select("doc_id", "_t", "to")
        rows = sent.mapInArrow(_sent(self.width), "node long, part int, role int, doc_id long, members binary")
        found = rows.repartition("node", "part").sortWithinPartitions("node", "part", "role").mapInArrow(_compared(self.percent), "a long, b long")
        return found.where("a <> b").distinct()

    def verified(self, pairs: DataFrame) -> DataFrame:
        """Of settled pairs (a, b), those similar enough. b's set is sent to a's, in parts where many go to one."""
        parts = pairs.groupBy("a").agg(F.floor(F.count(F.lit(1)) / SENT).cast("int").alias("parts"))
        of = pairs.join(parts, "a").select(F.col("b").alias("doc_id"), _to(F.col("a"), F.pmod(F.xxhash64("b"), F.col("parts") + 1), 1))
        own = parts.select(F.col("a").alias("doc_id"), F.explode(F.sequence(F.lit(0), F.col("parts"))).alias("part")).select("doc_id", _to(F.col("doc_id"), F.col("part"), 0))
        return self._verified(of.unionByName(own))

    def left_over(self, open_rows: DataFrame) -> DataFrame:
        """Verified pairs among documents of one bucket in two components.

        A document of the smaller component and the other's documents of one size are bounded by where the first shingle that
        they share stands. What may be similar meets in parts of the larger component, each of a bounded number of prefix
        shingles; pairs whose prefixes share enough are verified by their whole sets.
        """
        members = self._written(open_rows.groupBy("component", "doc_id", "n").agg(F.array_sort(F.collect_set("token")).alias("tokens")))
        parts = members.groupBy("component").agg(F.sum(F.size("tokens")).alias("weight")).withColumn("parts", F.ceil(F.col("weight") / PART).cast("int"))
        groups = open_rows.groupBy("token", F.col("component").alias("other"), F.col("n").alias("other_n")).agg(F.min("pos").alias("other_pos"))
        small, large = sized(parts.select("component", "weight")), sized(parts.select(F.col("component").alias("other"), F.col("weight").alias("other_weight"), "parts"))
        # the first shingle that two documents share stands early enough in both
        fits = (F.col("component") != F.col("other")) & self._possible(F.col("n"), F.col("other_n"), F.col("pos"), F.col("other_pos"))
        less = (F.col("weight") < F.col("other_weight")) | ((F.col("weight") == F.col("other_weight")) & (F.col("component") < F.col("other")))
        met = open_rows.join(small, "component").join(groups.join(large, "other"), "token").where(fits & less)
        met = self._written(met.select("doc_id", "other", "parts").distinct())
        sent = met.join(members.select("doc_id", "n", "tokens"), "doc_id").select(F.col("other").alias("node"), F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), F.lit(1).alias("role"), "doc_id", "n", "tokens")
        wanted = met.select(F.col("other").alias("component"), "parts").distinct()
        held = members.join(wanted, "component").select(F.col("component").alias("node"), F.pmod(F.xxhash64("doc_id"), F.col("parts")).cast("int").alias("part"), F.lit(0).alias("role"), "doc_id", "n", "tokens")
        rows = sent.unionByName(held).repartition("node", "part").sortWithinPartitions("node", "part", "role")
        return self.verified(self._written(rows.mapInArrow(_bounded(self.percent), "a long, b long").where("a <> b").distinct()))

    def _labelled(self, rows: DataFrame, label: DataFrame, of: str) -> DataFrame:
        """rows with the component of the document in column `of`, itself where it has none."""
        return rows.join(label, F.col(of) == F.col("node"), "left").select(*rows.columns, F.coalesce("component", of).alias("component"))

    def _open(self, ranked: DataFrame, rows: DataFrame, members: DataFrame, label: DataFrame) -> DataFrame:
        """(token, doc_id, n, pos, component) of members of the groups in buckets with two components or more, and of the members of
        groups that themselves have two or more; an equal set once."""
        everyone = self._written(members.unionByName(members.select(F.col("head").alias("doc_id"), "head").distinct()))
        spread = self._written(self._labelled(everyone, label, "doc_id").groupBy("head").agg(F.min("component").alias("c0"), F.max("component").alias("c1")))
        known = rows.select("token", F.col("doc_id").alias("head"), "n", "pos")
        spans = self._labelled(known, label, "head").join(sized(spread), "head", "left").groupBy("token")
        tokens = spans.agg(F.min(F.least("component", "c0")).alias("c0"), F.max(F.greatest("component", "c1")).alias("c1")).where("c0 <> c1").select("token")
        torn = self._written(spread.where("c0 <> c1").select(F.col("head").alias("doc_id")))
        inside = ranked.join(sized(torn), "doc_id", "left_semi").select(F.col("doc_id").alias("head"), "n", F.posexplode("prefix").alias("pos", "token"))
        heads = known.join(tokens, "token", "left_semi").unionByName(inside.select("token", "head", "n", "pos"))
        each = heads.join(everyone, "head", "left").select("token", F.coalesce("doc_id", "head").alias("doc_id"), "n", "pos")
        ties = self.ties.groupBy("doc_id").agg(F.min("rep").alias("rep"))
        each = self._labelled(each, label, "doc_id").join(ties, "doc_id", "left").withColumn("doc_id", F.coalesce("rep", "doc_id"))
        return self._written(each.groupBy("token", "doc_id", "n").agg(F.min("pos").alias("pos"), F.min("component").alias("component")))

    def components(self) -> DataFrame:
        """(node, component) of all documents that a link or an equal set ties to others."""
        ranked = self.ranked()
        members = self.grouped(ranked)
        rows = self.buckets(ranked, members)
        near = rows.where(F.col("doc_id") != F.col("head")).where(self._possible(F.col("n"), F.col("head_n"), F.col("pos"), F.col("head_pos")))
        heads = near.groupBy("doc_id").agg(F.min("head").alias("low"), F.max("head").alias("high"))
        groups = self._written(heads.select(F.explode(F.array_distinct(F.array("low", "high"))).alias("a"), F.col("doc_id").alias("b")))
        own = members.select(F.col("head").alias("b"), F.col("doc_id").alias("member"))
        expanded = groups.join(own, "b").select("a", F.col("member").alias("b"))
        pairs = groups.unionByName(expanded).unionByName(own.select(F.col("b").alias("a"), F.col("member").alias("b")))
        links = self._written(self.verified(self._written(self._reps(pairs))).union(self.ties.select(F.col("doc_id").alias("a"), F.col("rep").alias("b"))))
        label = components(links)
        open_rows = self._open(ranked, rows, members, label)
        more = not open_rows.isEmpty()
        if more:
            links = links.union(self.left_over(open_rows))
        if more or self.by_row:
            discard(label)
            label = components(self._written(self._named(links)) if self.by_row else links)
        discard(*self.tables)
        return label

    def _named(self, links: DataFrame) -> DataFrame:
        """Links of rows as links of their ids; a row's own id may come to both ends."""
        ids = self.documents.where("n > 0 and doc_id is not null").select("row", F.col("doc_id").alias("id")).distinct()
        for c in ("a", "b"):
            links = links.join(ids, F.col(c) == F.col("row")).withColumn(c, F.col("id")).select("a", "b")
        return links.distinct()

    def result(self, label: DataFrame) -> DataFrame:
        """A row per row of the table: doc_id, n_shingles, component_id; label is what components() gives."""
        found = self.documents.select("doc_id", F.col("n").alias("n_shingles")).join(label, F.col("doc_id") == F.col("node"), "left")
        return found.select("doc_id", "n_shingles", F.coalesce("component", "doc_id").alias("component_id"))


def jaccard_join(docs: DataFrame, percent: int = 80, width: int = 5, **names: str) -> DataFrame:
    """A row per document: doc_id, n_shingles and component_id, the smallest doc_id that links reach."""
    join = JaccardJoin(docs, percent, width, **names)
    return join.result(join.components())


def one_of_each(docs: DataFrame, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of docs whose id is their component's smallest, with all their columns; rows without an id stay."""
    join = JaccardJoin(docs, percent, id_col=id_col, text_col=text_col)
    label = join.components()
    gone = written(join.result(label).where("doc_id <> component_id").select(F.col("doc_id").alias("_gone")).distinct())
    discard(join.documents, label)
    return docs.join(sized(gone), docs[id_col] == gone["_gone"], "left_anti")
