"""Token-id files with Elias-Fano document boundaries.

Documents are range-partitioned and sorted by doc_id, or by the columns of `order`;
each partition is a shard of two files in the shared folder: ``shard-k.ids``, the ids of its documents one after
another (16 bits each where the vocabulary allows, else 32), and ``shard-k.idx``,
a header, the doc_ids and the document ends as an Elias-Fano code. Files are
written under a name of the attempt and moved into place, so a lost executor's
task can be repeated. A manifest row tells each shard's documents and ids.

Encoding keeps the ids of chunks that were seen. Chunks are cut where the
pre-tokenizer always begins a new piece: around runs of white space, and between a
letter and a final ``.`` or ``,``; words of letters go straight to the
tokenizer's model, other chunks through all of it.

Null texts are empty (one end id); null ids come first; repeated rows are written
each, ties of doc_id in the order of their texts; an empty table writes no shard;
only doc_id and text are read, so other columns do not clash.
"""

from __future__ import annotations

import os
import re
import struct
import zlib
from array import array

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .bytehash import as_bytes
from .elias_fano import EliasFano
from .scratch import new_path, open_fs, stored

#: White space of the Unicode standard, as the pre-tokenizer's pattern has it.
_WHITE = r"\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
_CHUNK = re.compile(rf" ?[^{_WHITE}]+|[{_WHITE}]+(?![^{_WHITE}])|[{_WHITE}]")
MAGIC = b"LSTOK01\n"
#: Chunks that a worker knows, and the length up to which it keeps one: together they bound the memory.
CACHE, CACHED_LENGTH = 700_000, 64
MANIFEST = "shard int, path string, n_docs long, n_ids long"


def vocabulary() -> str:
    from logsift import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def _byte_letters() -> dict[int, str]:
    """The letter that stands for each byte in byte-level vocabularies: printable bytes for themselves, the others from U+0100 on."""
    keep = {*range(33, 127), *range(161, 173), *range(174, 256)}
    other = iter(range(256, 512))
    return {b: chr(b if b in keep else next(other)) for b in range(256)}


class Encoder(dict):
    """encode(text) -> bytes of ids, equal to the tokenizer's own result for the whole text.

    As a dict it holds the ids of the chunks seen; a missing chunk goes to the tokenizer's model.
    """

    def __init__(self, path: str, end_id: int = 0):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.model = self.tokenizer.model
        self.width = 2 if self.tokenizer.get_vocab_size() <= 1 << 16 else 4
        self.code = "H" if self.width == 2 else "I"
        self.end = array(self.code, [end_id]).tobytes()
        self.special = [x.content for x in self.tokenizer.get_added_tokens_decoder().values()]
        self.letters = _byte_letters()
        self.space = self.letters[32]

    def __missing__(self, chunk: str) -> bytes:
        if len(chunk) > 2 and chunk[-1] in ".," and chunk[-2].isalpha():  # always two pieces
            out = self[chunk[:-1]] + self[chunk[-1]]
        elif (word := chunk[1:] if chunk[0] == " " else chunk).isalpha():  # always one piece, as the model knows it
            if not word.isascii():
                word = word.encode().decode("latin-1").translate(self.letters)
            out = array(self.code, [t.id for t in self.model.tokenize(self.space + word if chunk[0] == " " else word)]).tobytes()
        else:
            out = array(self.code, self.tokenizer.encode(chunk, add_special_tokens=False).ids).tobytes()
        if len(chunk) <= CACHED_LENGTH:
            self[chunk] = out
        return out

    def encode(self, text: str) -> bytes:
        """Ids of the text, with the end id. It is cut around white space, where the pre-tokenizer begins a new piece."""
        if any(s in text for s in self.special):
            return array(self.code, self.tokenizer.encode(text, add_special_tokens=False).ids).tobytes() + self.end
        if len(self) > CACHE:
            self.clear()
        return b"".join(map(self.__getitem__, _CHUNK.findall(text))) + self.end


_ENCODERS: dict[tuple, Encoder] = {}


def encoder_of(path: str, end_id: int) -> Encoder:
    """One per Python worker: its chunks stay known from task to task."""
    if (path, end_id) not in _ENCODERS:
        _ENCODERS[path, end_id] = Encoder(path, end_id)
    return _ENCODERS[path, end_id]


def write(docs: DataFrame, path: str, vocabulary_path: str | None = None, end_id: int = 0, order: tuple = ()) -> DataFrame:
    """Writes the shards of docs below path, by doc_id and text or in the order of the columns `order`; returns the manifest, which is stored beside them."""
    vocabulary_path = vocabulary_path or vocabulary()
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), docs["text"].alias("text"), *[c.alias(f"_order{k}") for k, c in enumerate(order)])
    by = [f"_order{k}" for k in range(len(order))]
    rows = rows.repartitionByRange(*by or ["doc_id"]).sortWithinPartitions(*by or ["doc_id", "text"]).select("doc_id", "text")

    def put(batches):
        import pyarrow as pa
        from pyspark import TaskContext

        shard, attempt = TaskContext.get().partitionId(), TaskContext.get().taskAttemptId()
        first = next((b for b in batches if b.num_rows), None)
        if first is None:
            return
        fs, folder = open_fs(path)
        fs.create_dir(folder, recursive=True)
        encoder = encoder_of(vocabulary_path, end_id)
        name = f"{folder}/shard-{shard:06d}"
        doc_ids, ends, total = [], [0], 0

        def every():
            yield first
            yield from batches

        with fs.open_output_stream(f"{name}.ids.{attempt}") as out:
            for batch in every():
                texts = [x.decode("utf-8", "replace") for x in as_bytes(batch.column("text"))]
                for text in texts:
                    ids = encoder.encode(text)
                    out.write(ids)
                    total += len(ids) // encoder.width
                    ends.append(total)
                doc_ids += batch.column("doc_id").to_pylist()
        null = np.array([x is None for x in doc_ids], bool)
        code = EliasFano.build(ends).to_bytes()
        with fs.open_output_stream(f"{name}.idx.{attempt}") as out:
            out.write(MAGIC + struct.pack("<BQQ", encoder.width, len(doc_ids), len(code)))
            out.write(np.packbits(null).tobytes() + np.array([x or 0 for x in doc_ids], "<i8").tobytes() + code)
        for kind in ("ids", "idx"):
            fs.move(f"{name}.{kind}.{attempt}", f"{name}.{kind}")
        yield pa.RecordBatch.from_arrays([pa.array([shard], pa.int32()), pa.array([f"{path}/shard-{shard:06d}"]), pa.array([len(doc_ids)], pa.int64()), pa.array([total], pa.int64())], names=["shard", "path", "n_docs", "n_ids"])

    return stored(rows.mapInArrow(put, MANIFEST), "manifest")


class Shard:
    """Reader of one shard: ends by select, ids by range."""

    def __init__(self, fs, name: str):
        with fs.open_input_file(f"{name}.idx") as f:
            data = f.read()
        assert data[: len(MAGIC)] == MAGIC
        self.width, self.n, size = struct.unpack_from("<BQQ", data, len(MAGIC))
        at = len(MAGIC) + 17
        nulls = (self.n + 7) // 8
        self.null = np.unpackbits(np.frombuffer(data, np.uint8, nulls, at))[: self.n].astype(bool)
        self.doc_ids = np.frombuffer(data, "<i8", self.n, at + nulls)
        self.ends = EliasFano.from_bytes(data[at + nulls + 8 * self.n :][:size])
        self.file = fs.open_input_file(f"{name}.ids")

    def ids(self, k: int) -> np.ndarray:
        """Ids of the k-th document of the shard, found by two selects."""
        a, b = self.ends.select(k), self.ends.select(k + 1)
        return np.frombuffer(self.file.read_at((b - a) * self.width, a * self.width), f"<u{self.width}")

    def close(self) -> None:
        self.file.close()


READ = "doc_id long, start long, n_tokens long, ids_crc32 long"


def read(manifest: DataFrame) -> DataFrame:
    """doc_id, start (ids of all documents before it), n_tokens, ids_crc32 of each document in the files."""
    before = F.coalesce(F.sum("n_ids").over(Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    placed = manifest.withColumn("start", before).repartition(int(manifest.sparkSession.conf.get("spark.sql.shuffle.partitions")), "shard")

    def get(batches):
        import pyarrow as pa

        for batch in batches:
            for row in batch.to_pylist():
                shard = Shard(*open_fs(row["path"]))
                ends = shard.ends.all().astype(np.int64)
                for a in range(0, shard.n, 4096):
                    b = min(shard.n, a + 4096)
                    crc = [zlib.crc32(shard.ids(k).astype("<u4").tobytes()) for k in range(a, b)]
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(shard.doc_ids[a:b], mask=shard.null[a:b]), pa.array(ends[a:b] + row["start"]), pa.array(ends[a + 1 : b + 1] - ends[a:b]), pa.array(crc, pa.int64())],
                        names=["doc_id", "start", "n_tokens", "ids_crc32"],
                    )
                shard.close()

    return placed.mapInArrow(get, READ)


def encode_and_read(docs: DataFrame, vocabulary_path: str | None = None, order: tuple = ()) -> DataFrame:
    return read(write(docs, new_path(docs.sparkSession, "tokens"), vocabulary_path, order=order))


def stored_order(docs: DataFrame) -> tuple:
    """Columns that sort the rows of Parquet files that Spark wrote as they lie there: partition, its further files, row."""
    of = docs.metadataColumn("_metadata")
    return F.regexp_extract(of["file_name"], r"^part-(\d+)", 1).cast("long"), of["file_name"], of["row_index"]


def op10_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_and_read(spark.read.parquet(f"{sf_dir}/documents.parquet"))
