"""Exact removal of long repeated byte strings by sorting position-rank pairs at growing offsets.

A byte goes if a LENGTH-byte string that covers it also starts anywhere else, in
the same document or another. Ranks are 64-bit fingerprints: the rank of the string
of n bytes at a position, so that a round may take any larger offset; positions
whose rank is unique at one offset are out of the next.

Sorting every position of every text moves a hundred times the text. So positions
are taken together as long as they share their fate:

 offset GRAM   each start of LENGTH bytes stands for one anchor, the least rank among
               the GRAM-byte strings inside it. Equal strings have equal anchors at
               equal distances. Anchors are about a two-hundredth of the positions;
               unique ones end here, with all their starts.
 whole blocks  starts of one anchor fall into blocks of BLOCK distances. The rank of
               a block is that of all bytes its strings cover; if it repeats, so do
               all of its starts.
 offset LENGTH where blocks of one anchor and distance, equal in the bytes that all of
               their strings share, differ as a whole, one of each kind is resolved start
               by start: the ranks of the LENGTH-byte strings.

Ranks that decide (of blocks and of single strings) are pairs of two independent 64-bit
fingerprints, 128 bits together; anchors are 64 bits, and only choose what is looked at.

Equal texts are one text here; copies of at least LENGTH bytes go whole. Only
texts that hold a repeated anchor are moved, once.

`sharing` finds, by the same rounds over words in place of bytes, the texts that hold a
passage of WORDS words of another document, however short its words are.

Null and empty texts have no bytes. Rows that repeat a text, with whatever id, are
copies. Null ids are kept. An empty table gives no rows. Only doc_id and text are
read.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bytehash import Rolling, Words, as_bytes, in_runs, mix
from .scratch import forget, stored

LENGTH, GRAM, BLOCK = 400, 100, 32
WORDS, WORD_GRAM, WORD_BLOCK = 50, 12, 8
CHUNK, MOST = 1 << 19, 1 << 22
_POS = np.uint64((1 << 24) - 1)


def keys_of(text: bytes) -> tuple[int, int]:
    d = hashlib.md5(text).digest()
    return int.from_bytes(d[:8], "big", signed=True), int.from_bytes(d[8:], "big", signed=True)


def key_columns(text):
    """The same two numbers as columns."""
    m = F.md5(text)
    half = lambda a: F.expr("0").cast("long") + F.conv(F.substring(m, a, 16), 16, -10).cast("long")
    return half(1), half(17)


def bytes_of(texts: list[bytes]) -> list[np.ndarray]:
    return [np.frombuffer(t, np.uint8) for t in texts]


def words_of(texts: list[bytes]) -> list[np.ndarray]:
    """A 64-bit hash for each word, A-Z lower-cased."""
    out = []
    for part in in_runs([len(t) for t in texts], CHUNK):
        w = Words(texts[part])
        out += [w.hash[a:b] for a, b in zip(w.first[:-1], w.first[1:])]
    return out


def segments(texts: list[np.ndarray], length: int):
    """Lists of (index, offset, units) of texts packed together; a text above MOST units comes in overlapping parts, each with its own starts."""
    parts = []
    for k, t in enumerate(texts):
        if len(t) >= length:
            parts += [(k, a, t[a : a + MOST + length - 1]) for a in range(0, max(1, len(t) - length + 1), MOST)]
    for run in in_runs([len(p[2]) for p in parts], CHUNK):
        yield parts[run]


class Starts:
    """Starts of strings of `length` units in some texts, and the anchor of each."""

    def __init__(self, parts: list, length: int, gram: int):
        self.raw = np.concatenate([p[2] for p in parts])
        size = np.array([len(p[2]) for p in parts], np.int64)
        first = np.cumsum(size) - size
        count = size - length + 1
        self.part = np.repeat(np.arange(len(parts)), count)
        inside = np.arange(int(count.sum())) - np.repeat(np.cumsum(count) - count, count)
        self.at = first[self.part] + inside  # in raw
        self.offset = inside + np.array([p[1] for p in parts], np.int64)[self.part]  # in the text
        self.text = np.array([p[0] for p in parts], np.int64)[self.part]
        self.roll = Rolling(self.raw)
        self.grams = self.roll.windows(gram)
        least = (self.grams & ~_POS) | np.arange(len(self.grams), dtype=np.uint64)
        width, have = length - gram + 1, 1
        while have * 2 <= width:
            least = np.minimum(least[:-have], least[have:])
            have *= 2
        if have < width:
            least = np.minimum(least[: len(least) - (width - have)], least[width - have :])
        self.anchor = (least[self.at] & _POS).astype(np.int64)  # in raw

    def new_anchor(self) -> np.ndarray:
        """Where the anchor differs from that of the start before."""
        return np.concatenate([[True], (self.anchor[1:] != self.anchor[:-1]) | (self.part[1:] != self.part[:-1])]) if len(self.at) else np.zeros(0, bool)


def anchors(docs: DataFrame, length: int, gram: int, units, across: bool) -> DataFrame:
    """anchor, k1, k2, low, high: each anchor of each text (keys k1, k2), with the least and largest mark of its places (across: of its texts)."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            texts = list({t: None for t in as_bytes(batch.column("text"))})
            keys = np.array([keys_of(t) for t in texts], np.int64).reshape(-1, 2)
            for parts in segments(units(texts), length):
                s = Starts(parts, length, gram)
                new = s.new_anchor()
                k, place = keys[s.text[new]], (s.offset + s.anchor - s.at)[new] * (not across)
                mark = mix(mix(k[:, 0].view(np.uint64) + np.uint64(1)) ^ mix(k[:, 1].view(np.uint64)) ^ mix(place.astype(np.uint64) + np.uint64(7))).view(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(s.grams[s.anchor[new]].view(np.int64)), pa.array(k[:, 0]), pa.array(k[:, 1]), pa.array(mark)], names=["anchor", "k1", "k2", "mark"])

    rows = docs.select("text").mapInArrow(run, "anchor long, k1 long, k2 long, mark long")
    return rows.groupBy("anchor", "k1", "k2").agg(F.min("mark").alias("low"), F.max("mark").alias("high"))


def blocks(texts: DataFrame, length: int, gram: int, block: int, units) -> DataFrame:
    """place, kind, kind2, k1, k2, first, n: blocks of starts whose anchors (column anchors) repeat."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            text, k1, k2 = as_bytes(batch.column("text")), np.asarray(batch.column("k1")), np.asarray(batch.column("k2"))
            lists = batch.column("anchors")
            values, offsets = np.asarray(lists.values).view(np.uint64), np.asarray(lists.offsets)
            for parts in segments(units(text), length):
                s = Starts(parts, length, gram)
                gram_of = s.grams[s.anchor]
                # the starts before each change of anchor share theirs, so one look-up a change
                new = np.flatnonzero(s.new_anchor())
                hit = np.zeros(len(new), bool)
                for k in np.unique(s.text[new]):
                    mine = s.text[new] == k
                    hit[mine] = np.isin(gram_of[new[mine]], values[offsets[k] : offsets[k + 1]])
                keep = np.flatnonzero(np.repeat(hit, np.diff(np.concatenate([new, [len(s.at)]]))))
                if not len(keep):
                    continue
                distance = (s.anchor - s.at)[keep]
                group = distance // block
                edge = np.flatnonzero(np.concatenate([[True], (keep[1:] != keep[:-1] + 1) | (s.anchor[keep[1:]] != s.anchor[keep[:-1]]) | (group[1:] != group[:-1]) | (s.part[keep[1:]] != s.part[keep[:-1]])]))
                last = np.concatenate([edge[1:], [len(keep)]]) - 1
                a, b = keep[edge], keep[last]
                # all strings of a block share these bytes: blocks that differ in them have no string in common
                core = s.anchor[a] - block * group[edge]
                place = mix(gram_of[a] + mix(group[edge].astype(np.uint64) + np.uint64(3)) + s.roll.spans(core, core - (block - 1) + length))
                kind, kind2 = (mix(r.spans(s.at[a], s.at[b] + length) + mix(distance[edge].astype(np.uint64) + np.uint64(11))) for r in (s.roll, Rolling(s.raw, 1)))
                t = s.text[a]
                yield pa.RecordBatch.from_arrays([pa.array(place.view(np.int64)), pa.array(kind.view(np.int64)), pa.array(kind2.view(np.int64)), pa.array(k1[t]), pa.array(k2[t]), pa.array(s.offset[a]), pa.array((b - a + 1).astype(np.int32))], names=["place", "kind", "kind2", "k1", "k2", "first", "n"])

    return texts.mapInArrow(run, "place long, kind long, kind2 long, k1 long, k2 long, first long, n int")


def single_starts(texts: DataFrame, length: int, units) -> DataFrame:
    """rank, rank2, k1, k2, start, alone: the starts of the blocks in column parts (first, n, alone)."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            text, k1, k2 = units(as_bytes(batch.column("text"))), np.asarray(batch.column("k1")), np.asarray(batch.column("k2"))
            parts = batch.column("parts")
            offsets, fields = np.asarray(parts.offsets), parts.values
            first, n, alone = (np.asarray(fields.field(c)) for c in ("first", "n", "alone"))
            for k, t in enumerate(text):
                mine = offsets[k] + np.argsort(first[offsets[k] : offsets[k + 1]], kind="stable")
                for part in in_runs([1 + int(x) for x in n[mine]], CHUNK):  # a very long text in several runs
                    f, m = first[mine[part]], n[mine[part]].astype(np.int64)
                    start = np.repeat(f - np.concatenate([[0], np.cumsum(m)[:-1]]), m) + np.arange(int(m.sum()))
                    low = int(start.min())
                    raw = t[low : int(start.max()) + length]
                    rank, rank2 = (Rolling(raw, q).spans(start - low, start - low + length) for q in (0, 1))
                    made = [rank.view(np.int64), rank2.view(np.int64), np.full(len(start), k1[k]), np.full(len(start), k2[k]), start, np.repeat(alone[mine[part]], m)]
                    yield pa.RecordBatch.from_arrays([pa.array(x) for x in made], names=["rank", "rank2", "k1", "k2", "start", "alone"])

    return texts.mapInArrow(run, "rank long, rank2 long, k1 long, k2 long, start long, alone boolean")


CUT = "k1 long, k2 long, n_removed long, spans array<struct<begin:long,end:long>>, kept_sha256 string"


def cut(texts: DataFrame, length: int) -> DataFrame:
    """What is left of each text after the strings at the starts in column parts (first, n) are gone."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            parts = batch.column("parts")
            offsets, fields = np.asarray(parts.offsets), parts.values
            first, n = np.asarray(fields.field("first")), np.asarray(fields.field("n")).astype(np.int64)
            removed, spans, digest = [], [], []
            for k, t in enumerate(as_bytes(batch.column("text"))):
                a, m = first[offsets[k] : offsets[k + 1]], n[offsets[k] : offsets[k + 1]]
                order = np.argsort(a, kind="stable")
                a, b = a[order], (a + m - 1 + length)[order]
                reach = np.maximum.accumulate(b)
                new = np.concatenate([[True], a[1:] > reach[:-1]])
                begin, end = a[new], reach[np.concatenate([new[1:], [True]])]
                h, at = hashlib.sha256(), 0
                for x, y in zip(begin.tolist(), end.tolist()):
                    h.update(t[at:x])
                    at = y
                h.update(t[at:])
                removed.append(int((end - begin).sum()))
                spans.append([{"begin": x, "end": y} for x, y in zip(begin.tolist(), end.tolist())])
                digest.append(h.hexdigest())
            kind = pa.list_(pa.struct([("begin", pa.int64()), ("end", pa.int64())]))
            yield pa.RecordBatch.from_arrays([batch.column("k1"), batch.column("k2"), pa.array(removed, pa.int64()), pa.array(spans, kind), pa.array(digest)], names=["k1", "k2", "n_removed", "spans", "kept_sha256"])

    return texts.mapInArrow(run, CUT)


KEYS = ["k1", "k2"]


def found_again(docs: DataFrame, nodes: DataFrame, length: int, gram: int, block: int, units, across: bool = False) -> tuple[DataFrame, DataFrame]:
    """(k1, k2, text of the texts with a repeated anchor; k1, k2, first, n: their starts whose string starts elsewhere too), both stored. across: elsewhere is in another text.

    Each side of a join that has one row a key is stored first: then Spark sees both sides' sizes, and deals a frequent key's rows to several tasks.
    """
    text, mark = F.coalesce("text", F.lit("")), lambda *c: F.xxhash64(*KEYS, *(() if across else c))
    k1, k2 = key_columns(text)
    found = stored(anchors(docs, length, gram, units, across), "anchors")
    again = stored(found.groupBy("anchor").agg(F.min("low").alias("low"), F.max("high").alias("high")).where("low <> high").select("anchor"), "again")
    per_text = found.select("anchor", *KEYS).join(again, "anchor").groupBy(*KEYS).agg(F.collect_list("anchor").alias("anchors")).join(nodes, KEYS)
    wide = docs.select(F.col("doc_id").alias("id"), text.alias("text"), k1.alias("r1"), k2.alias("r2"))
    same = wide["id"].eqNullSafe(per_text["id"]) & (wide["r1"] == per_text["k1"]) & (wide["r2"] == per_text["k2"])
    chosen = stored(wide.join(per_text, same).select(*KEYS, "text", "anchors"), "chosen")
    copied = None
    if across:  # equal texts are one row of nodes: those long enough have an anchor
        copied = stored(found.select(*KEYS).distinct().join(nodes.where("copies > 1").select(*KEYS), KEYS), "copied").withColumns({"first": F.lit(0).cast("long"), "n": F.lit(1)})
    forget(found, again)

    kind = ["place", "kind", "kind2"]
    places = stored(blocks(chosen, length, gram, block, units), "blocks")
    kinds = places.groupBy(*kind).agg(F.min(mark("first")).alias("low"), F.max(mark("first")).alias("high"), F.min(F.struct(*KEYS, "first", "n")).alias("one"))
    kinds = stored(kinds.select(*kind, (F.col("low") == F.col("high")).alias("alone"), "one"), "kinds")
    mixed = stored(kinds.groupBy("place").agg(F.count(F.lit(1)).alias("kinds")).where("kinds > 1").select("place"), "mixed")
    parts = kinds.join(mixed, "place", "left_semi").select("one.*", "alone").groupBy(*KEYS).agg(F.collect_list(F.struct("first", "n", "alone")).alias("parts"))
    texts = chosen.select(*KEYS, "text")
    singles = stored(single_starts(parts.join(texts, KEYS), length, units), "singles")
    twice = singles.groupBy("rank", "rank2").agg(F.min(mark("start")).alias("low"), F.max(mark("start")).alias("high")).where("low <> high").select("rank", "rank2")
    twice = stored(twice, "twice")
    by_start = singles.where("alone").join(twice, ["rank", "rank2"]).select(*KEYS, F.col("start").alias("first"), F.lit(1).alias("n"))
    by_block = places.join(stored(kinds.where("not alone").select(*kind), "repeated"), kind).select(*KEYS, "first", "n")
    gone = stored(by_block.union(by_start) if copied is None else by_block.union(by_start).union(copied), "gone")
    forget(places, kinds, mixed, singles, twice)
    return texts, gone


def distinct_texts(docs: DataFrame) -> DataFrame:
    """k1, k2, id, copies: one row stands for all rows with its text."""
    k1, k2 = key_columns(F.coalesce("text", F.lit("")))
    return docs.select("doc_id", k1.alias("k1"), k2.alias("k2")).groupBy(*KEYS).agg(F.min("doc_id").alias("id"), F.count(F.lit(1)).alias("copies"))


def sharing(docs: DataFrame, words: int = WORDS, gram: int = WORD_GRAM) -> DataFrame:
    """k1, k2 of the texts that hold a run of so many words that another row's text holds too, stored."""
    _, gone = found_again(docs, stored(distinct_texts(docs), "texts"), words, gram, WORD_BLOCK, words_of, across=True)
    return stored(gone.select(*KEYS).distinct(), "sharing")


def repeats(docs: DataFrame, length: int = LENGTH, gram: int = GRAM) -> DataFrame:
    """doc_id, n_bytes, n_removed, spans (removed runs [begin, end), null for a whole copy), n_spans, kept_sha256, and the text's keys k1, k2; one row per row of docs."""
    text = F.coalesce("text", F.lit(""))
    k1, k2 = key_columns(text)
    own = docs.select("doc_id", k1.alias("k1"), k2.alias("k2"), F.octet_length(text).cast("long").alias("n_bytes"), F.sha2(text.cast("binary"), 256).alias("sha"))
    nodes = stored(distinct_texts(docs), "texts")
    texts, gone = found_again(docs, nodes, length, gram, BLOCK, bytes_of)
    cuts = cut(gone.groupBy(*KEYS).agg(F.collect_list(F.struct("first", "n")).alias("parts")).join(texts, KEYS), length).dropDuplicates(KEYS)

    got = own.join(cuts, KEYS, "left").join(nodes.where("copies > 1").select(*KEYS, "copies"), KEYS, "left")
    copy = F.col("copies").isNotNull() & (F.col("n_bytes") >= length)
    return got.select(
        "doc_id", "n_bytes", F.when(copy, F.col("n_bytes")).otherwise(F.coalesce("n_removed", F.lit(0))).alias("n_removed"), F.when(~copy, F.col("spans")).alias("spans"),
        F.when(copy, F.lit(1)).otherwise(F.coalesce(F.size("spans"), F.lit(0))).cast("long").alias("n_spans"),
        F.when(copy, F.sha2(F.lit(b""), 256)).otherwise(F.coalesce("kept_sha256", "sha")).alias("kept_sha256"), *KEYS, F.col("copies").isNotNull().alias("copied"),
    )


def op9_repeated_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """shares_passage: 1 where the text holds a run of WORDS words of another document, which may be shorter than LENGTH bytes; it removes nothing."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    got = repeats(docs).join(sharing(docs).withColumn("shared", F.lit(1)), KEYS, "left")
    return got.select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", F.coalesce("shared", F.lit(0)).alias("shares_passage"))
