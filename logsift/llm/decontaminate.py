"""Benchmark decontamination with one Aho-Corasick automaton.

Texts are lower-cased (A-Z) and reduced to words; windows of WIDTH consecutive
words of a benchmark item (the whole item where it has fewer) are the patterns of
one automaton over the normalised text. A text is scanned once; a match's end is
turned back to word numbers, and, for matching texts only, to character offsets
of the original.

The benchmark is read to the driver in blocks, each with at most BLOCK_BYTES bytes of
patterns, which bounds the automaton (about 40 times that; long items are cut into
overlapping pieces). A worker builds a block's automaton once and keeps it from task to
task. A benchmark of one block is one pass without a shuffle. Of several blocks, each is
a pass of its own, with one automaton in memory: it keeps what it finds by a digest of
the text, and the finds of all passes are joined with the texts at the end.

Null and empty texts have no words and no hits; items without words (or null)
have no windows; repeated rows are judged each; without items nothing is hit; an
empty table gives no rows. Only doc_id and text are read, so other columns do not
clash.
"""

from __future__ import annotations

import hashlib
import re
import uuid

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bytehash import as_bytes
from .scratch import stored

WIDTH = 10
BLOCK_BYTES = 4 << 20
_KEEP = bytes(x if 48 <= x <= 57 or 97 <= x <= 122 or x >= 128 else 32 for x in range(256))
_WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
SCHEMA = "n_words long, hits array<struct<first:int,last:int>>, spans array<struct<begin:int,end:int>>, items array<string>"


def words_of(text: bytes) -> list[bytes]:
    return text.lower().translate(_KEEP).split()


def windows(words: list[bytes], width: int = WIDTH) -> list[list[bytes]]:
    return [words[k : k + width] for k in range(max(1, len(words) - width + 1))] if words else []


def pieces(words: list[bytes], most: int, width: int):
    """Overlapping pieces of words with all their windows, each of about `most` bytes of patterns or less; shorter items are one piece."""
    first, n = 0, 0
    for k, w in enumerate(words):
        n += (len(w) + 1) * min(width, len(words))
        if n > most and k + 1 - first > width:
            yield words[first:k]
            first, n = k - width + 1, width * sum(len(x) + 1 for x in words[k - width + 1 : k + 1])
    if words:
        yield words[first:]


def blocks(benchmark: DataFrame, most: int = BLOCK_BYTES, width: int = WIDTH):
    """Lists of (item id as string, words), of at most `most` bytes of patterns each (or one piece)."""
    block, total = [], 0
    for row in benchmark.select(F.col("item_id").cast("string").alias("i"), "text").toLocalIterator():
        for words in pieces(words_of((row["text"] or "").encode()), most, width):
            n = min(width, len(words)) * sum(len(w) + 1 for w in words)
            if block and total + n > most:
                yield block
                block, total = [], 0
            block.append((row["i"], words))
            total += n
    yield block


class Scanner:
    """One automaton over the windows of a block of items."""

    def __init__(self, block, width: int = WIDTH):
        import ahocorasick

        found: dict[bytes, tuple[int, set]] = {}
        for item, words in block:
            for w in windows(words, width):
                found.setdefault(b" " + b" ".join(w) + b" ", (len(w), set()))[1].add(item)
        self.machine = ahocorasick.Automaton()
        for pattern, value in found.items():
            self.machine.add_word(pattern.decode("latin-1"), value)
        if found:
            self.machine.make_automaton()
        self.any = bool(found)

    def scan(self, text: bytes) -> tuple[int, list[tuple[int, int]], set]:
        """Number of words, merged runs of hit words (first, last), items hit."""
        words = words_of(text)
        if not self.any or not words:
            return len(words), [], set()
        line = " " + b" ".join(words).decode("latin-1") + " "
        runs, items = [], set()
        ends = None
        for at, (n, who) in self.machine.iter(line):
            if ends is None:
                ends = np.cumsum([len(w) + 1 for w in words])
            last = int(np.searchsorted(ends, at))
            runs.append((last - n + 1, last))
            items |= who
        return len(words), merge(runs), items


def original_spans(text: str, runs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Runs of words as character offsets [begin, end) of the original text."""
    if not runs:
        return []
    lower = text.translate({k: k + 32 for k in range(65, 91)})
    at = [m.span() for m in _WORD.finditer(lower)]
    return [(at[a][0], at[b][1]) for a, b in runs]


_SCANNERS: dict[str, Scanner] = {}


def scanner_of(key: str, block, width: int) -> Scanner:
    """Built once per Python worker; the one of the block before is dropped."""
    if key not in _SCANNERS:
        _SCANNERS.clear()
        _SCANNERS[key] = Scanner(block.value, width)
    return _SCANNERS[key]


def pair_of(a: str, b: str):
    import pyarrow as pa

    return pa.list_(pa.struct([(a, pa.int32()), (b, pa.int32())]))


def judged(columns: list, names: list[str], texts: list[bytes], found):
    """The batch of those columns and, of each text, its words, hits, spans and items. found: (words, runs, items) of each text."""
    import pyarrow as pa

    n_words, runs, items = zip(*found) if texts else ((), (), ())
    hits = [[{"first": a, "last": b} for a, b in r] for r in runs]
    spans = [[{"begin": a, "end": b} for a, b in original_spans(t.decode(), r)] if r else [] for t, r in zip(texts, runs)]
    made = [pa.array(n_words, pa.int64()), pa.array(hits, pair_of("first", "last")), pa.array(spans, pair_of("begin", "end")), pa.array([sorted(x for x in w if x is not None) for w in items], pa.list_(pa.string()))]
    return pa.RecordBatch.from_arrays([*columns, *made], names=[*names, "n_words", "hits", "spans", "items"])


def find(docs: DataFrame, benchmark: DataFrame, width: int = WIDTH, most: int = BLOCK_BYTES, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Columns keep of docs, n_words, hits (runs of hit words), spans (of the original text), items (ids that occur); one row per row of docs."""
    sc, parts = docs.sparkSession.sparkContext, blocks(benchmark, most, width)
    block, more = next(parts), next(parts, None)
    rows = docs.select(*keep, F.col("text").alias("_text"))
    shape = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields[:-1]) + ", " + SCHEMA
    if more is not None:
        return joined(docs, rows, shape, keep, (x for y in ([block, more], parts) for x in y), width)
    key, shared = uuid.uuid4().hex, sc.broadcast(block)

    def scan(batches):
        s = scanner_of(key, shared, width)
        for batch in batches:
            texts = as_bytes(batch.column("_text"))
            yield judged([batch.column(c) for c in keep], list(keep), texts, [s.scan(t) for t in texts])

    return rows.mapInArrow(scan, shape)


def joined(docs: DataFrame, rows: DataFrame, shape: str, keep: tuple[str, ...], parts, width: int) -> DataFrame:
    """As find, for several blocks: a pass for each."""
    sc, found = docs.sparkSession.sparkContext, None

    def passed(key, shared):
        def scan(batches):
            import pyarrow as pa

            s = scanner_of(key, shared, width)
            for batch in batches:
                seen = {}
                for t in dict.fromkeys(as_bytes(batch.column("text"))):
                    _, runs, items = s.scan(t)
                    if runs:
                        seen[hashlib.md5(t).hexdigest()] = [{"first": a, "last": b} for a, b in runs], sorted(x for x in items if x is not None)
                hits, items = zip(*seen.values()) if seen else ((), ())
                yield pa.RecordBatch.from_arrays([pa.array(list(seen), pa.string()), pa.array(hits, pair_of("first", "last")), pa.array(items, pa.list_(pa.string()))], names=["digest", "hits", "items"])

        return scan

    for block in parts:
        shared = sc.broadcast(block)
        got = docs.select("text").mapInArrow(passed(uuid.uuid4().hex, shared), "digest string, hits array<struct<first:int,last:int>>, items array<string>")
        got = stored(got.dropDuplicates(["digest"]), "passages")
        shared.destroy()
        found = got if found is None else found.union(got)
    found = stored(found.groupBy("digest").agg(F.flatten(F.collect_list("hits")).alias("_runs"), F.array_distinct(F.flatten(F.collect_list("items"))).alias("_who")), "finds")
    wide = rows.withColumn("_digest", F.md5(F.coalesce("_text", F.lit("")))).join(found.withColumnRenamed("digest", "_digest"), "_digest", "left").select(*keep, "_text", "_runs", "_who")

    def gather(batches):
        for batch in batches:
            texts, runs, who = as_bytes(batch.column("_text")), batch.column("_runs").to_pylist(), batch.column("_who").to_pylist()
            found = [(len(words_of(t)), merge([(x["first"], x["last"]) for x in r or ()]), w or ()) for t, r, w in zip(texts, runs, who)]
            yield judged([batch.column(c) for c in keep], list(keep), texts, found)

    return wide.mapInArrow(gather, shape)


def merge(runs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(runs):
        if out and a <= out[-1][1] + 1:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def op2_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, bench = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "benchmark"))
    got = find(docs, bench)
    n_hit = F.aggregate("hits", F.lit(0).cast("long"), lambda a, x: a + x["last"] - x["first"] + 1)
    return got.select(
        "doc_id", "n_words", n_hit.alias("n_hit"), F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.size("hits") > 0).alias("contaminated"),
    )


ORACLE = r"""
with b as (
  select item_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as w
  from benchmark where text is not null),
p as (
  select distinct item_id, least(len(w), 10) as n, array_to_string(w[k:k + least(len(w), 10) - 1], ' ') as s
  from (select item_id, w, unnest(range(1, greatest(len(w) - 9, 1) + 1)) as k from b where len(w) > 0)),
d as (
  select doc_id, coalesce(regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'), []) as w
  from documents),
g as (
  select doc_id, k, n, array_to_string(w[k:k + n - 1], ' ') as s
  from (select doc_id, w, n, unnest(range(1, len(w) - n + 2)) as k from d, (select distinct n from p) where len(w) >= n)),
m as (select g.doc_id, g.k, g.n, p.item_id from g join p on g.n = p.n and g.s = p.s),
h as (select doc_id, count(distinct pos) as n_hit from (select doc_id, unnest(range(k, k + n)) as pos from m) group by doc_id),
i as (select doc_id, count(*) as n_items, sha256(string_agg(v, ',' order by v)) as items_sha256
      from (select distinct doc_id, item_id::varchar as v from m) group by doc_id)
select d.doc_id, len(d.w)::bigint as n_words, coalesce(h.n_hit, 0)::bigint as n_hit, coalesce(i.n_items, 0)::bigint as n_items,
  coalesce(i.items_sha256, sha256('')) as items_sha256, coalesce(h.n_hit, 0) > 0 as contaminated
from d left join h using (doc_id) left join i using (doc_id)
"""
