"""Token ids as Arrow files of equal-length sequences.

Documents are dealt by range of ``doc_id``, encoded, and packed one after another into sequences of
``seq_len`` ids. Every partition writes one Arrow IPC file whose record batches hold the same number
of fixed-size lists, so sequence *i* is found by arithmetic and read through a memory map without a
copy. A second small file per shard says where each document begins. The manifest of committed shards
is an ordinary table: files of failed task attempts are never listed there.

Nulls and ties: a null text counts as empty; a null ``doc_id`` sorts first; equal ids stay separate
documents, ordered by a hash of their text. An empty table gives no shards and no rows.
"""

from __future__ import annotations

import json
import os
import re
import unicodedata
import uuid
import zlib
from array import array
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from semkeys.llm.files import CACHES, open_fs, small_batches
from semkeys.plans.scratch import new_path, save

SEQ_LEN = 2048
BATCH_SEQUENCES = 64
CACHE_PIECES = 300_000


def _piece_pattern(marks: list[str]) -> re.Pattern:
    """Lower-cased text to the tokenizer's pieces, for texts below U+0180: contractions, runs of letters, single numbers, runs of the rest."""
    below = [chr(i) for i in range(0x180)]
    letters = "".join(c for c in below if unicodedata.category(c)[0] == "L")
    numbers = "".join(c for c in below if unicodedata.category(c)[0] == "N")
    blanks = "\t\n\x0b\x0c\r \x85\xa0"
    return re.compile("|".join([*map(re.escape, marks), f"[{letters}]+", f"[{numbers}]", f"[^{letters}{numbers}{blanks}]+"]))


_BEYOND = re.compile("[^\\x00-\u017f]")
CONTRACTIONS = ["'s", "'t", "'re", "'ve", "'m", "'ll", "'d"]  # fixed values of the tokenizer's pre-tokenizer


class WordEncoder:
    """Whole texts to id bytes with a tokenizer that splits a text into pieces before merging.

    ``word_bpe_49k`` lower-cases, drops white space and merges within pieces only, so a text's ids are
    its pieces' ids in a row. Each new piece is encoded by the tokenizers library once (many in one
    call, told apart by the ids that end a piece) and kept in a cache that is emptied at ``limit``
    entries. Texts with a character from U+0180 on, or with the start of a control string, are given to
    the library whole.
    """

    def __init__(self, path: str, limit: int = CACHE_PIECES):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.limit = limit
        self.code = "H" if self.tokenizer.get_vocab_size() <= 1 << 16 else "I"
        self.dtype = np.dtype("<u2" if self.code == "H" else "<u4")
        self.pieces: dict[str, bytes] = {}
        suffix = json.loads(self.tokenizer.to_str())["model"].get("end_of_word_suffix")
        vocabulary = self.tokenizer.get_vocab()
        self.ends = np.zeros(max(vocabulary.values()) + 1, bool)
        if suffix:
            self.ends[[i for t, i in vocabulary.items() if t.endswith(suffix)]] = True
        self.find = _piece_pattern(CONTRACTIONS).findall if suffix else None

    def _encode_each(self, texts: list[str]) -> list[bytes]:
        return [array(self.code, e.ids).tobytes() for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _learn_pieces(self, fresh: list[str]) -> None:
        for i in range(0, len(fresh), 2000):
            part = fresh[i : i + 2000]
            ids = np.array(self.tokenizer.encode(" ".join(part), add_special_tokens=False).ids, np.int64)
            stops = np.flatnonzero(self.ends[ids]) + 1
            if len(stops) != len(part) or (len(stops) and stops[-1] != len(ids)):
                self.pieces.update(zip(part, self._encode_each(part), strict=True))
                continue
            raw, at = ids.astype(self.dtype).tobytes(), 0
            for name, stop in zip(part, (stops * self.dtype.itemsize).tolist(), strict=True):
                self.pieces[name] = raw[at:stop]
                at = stop

    def _plain(self, text: str) -> bool:
        return self.find is not None and (text.isascii() or not _BEYOND.search(text)) and "<|" not in text

    def encode(self, texts: list[str]) -> list[bytes]:
        if len(self.pieces) > self.limit:
            self.pieces = {}
        split = [self.find(t.lower()) if self._plain(t) else None for t in texts]
        self._learn_pieces(list(set(chain.from_iterable(filter(None, split))).difference(self.pieces)))
        get = self.pieces.__getitem__
        whole = iter(self._encode_each([t for t, p in zip(texts, split, strict=True) if p is None]))
        return [next(whole) if p is None else b"".join(map(get, p)) for p in split]


_encoders: dict[str, WordEncoder] = {}
CACHES.append(_encoders.clear)


def encoder_of(path: str) -> WordEncoder:
    """One encoder per worker process, whose cache outlives a task, but not a lean one of another stage."""
    if path not in _encoders:
        _encoders[path] = WordEncoder(path)
    return _encoders[path]


class ShardWriter:
    """Packs ids into fixed-size lists and writes them in batches of equal row counts."""

    def __init__(self, uri: str, dtype: np.dtype, seq_len: int):
        self.fs, self.path = open_fs(uri)
        self.seq_len, self.dtype = seq_len, dtype
        kind = pa.uint16() if dtype.itemsize == 2 else pa.uint32()
        self.schema = pa.schema([("input_ids", pa.list_(kind, seq_len)), ("mask", pa.list_(pa.bool_(), seq_len))])
        self.sink = self.fs.open_output_stream(self.path)
        self.out = pa.ipc.new_file(self.sink, self.schema)
        self.kind, self.parts, self.held, self.tokens, self.sequences = kind, [], 0, 0, 0

    def add(self, ids: bytes) -> None:
        self.parts.append(ids)
        self.held += len(ids) // self.dtype.itemsize
        self.tokens += len(ids) // self.dtype.itemsize
        if self.held >= BATCH_SEQUENCES * self.seq_len:
            self._flush(last=False)

    def _flush(self, last: bool) -> None:
        ids = np.frombuffer(b"".join(self.parts), self.dtype)
        step, at = BATCH_SEQUENCES * self.seq_len, 0
        while len(ids) - at >= step or (last and at < len(ids)):
            part = ids[at : at + step]
            rows = -(-len(part) // self.seq_len)
            full = np.zeros(rows * self.seq_len, self.dtype)
            full[: len(part)] = part
            mask = np.arange(len(full)) < len(part)
            self.out.write_batch(pa.record_batch([pa.FixedSizeListArray.from_arrays(pa.array(full, self.kind), self.seq_len), pa.FixedSizeListArray.from_arrays(pa.array(mask), self.seq_len)], schema=self.schema))
            self.sequences += rows
            at += len(part)
        rest = ids[at:].tobytes()
        self.parts, self.held = [rest], len(rest) // self.dtype.itemsize

    def close(self) -> None:
        self._flush(last=True)
        self.out.close()
        self.sink.close()


class TokenFile:
    """Random access to the sequences of one shard; a local file is memory-mapped."""

    def __init__(self, uri: str):
        fs, path = open_fs(uri)
        self.source = pa.memory_map(path) if fs.type_name == "local" else fs.open_input_file(path)
        self.reader = pa.ipc.open_file(self.source)
        self.batches = self.reader.num_record_batches
        field = self.reader.schema.field("input_ids").type
        self.seq_len, self.dtype = field.list_size, np.dtype(field.value_type.to_pandas_dtype())

    def sequence(self, i: int) -> np.ndarray:
        """Ids of sequence ``i`` as a view of the file."""
        column = self.reader.get_batch(i // BATCH_SEQUENCES).column(0)
        return column.values.to_numpy(zero_copy_only=True)[i % BATCH_SEQUENCES * self.seq_len :][: self.seq_len]

    def mask(self, i: int) -> np.ndarray:
        """True where sequence ``i`` holds an id, False where it is padded."""
        column = self.reader.get_batch(i // BATCH_SEQUENCES).column(1)
        return column.values.slice(i % BATCH_SEQUENCES * self.seq_len, self.seq_len).to_numpy(zero_copy_only=False)

    def tokens(self, start: int, count: int) -> np.ndarray:
        """``count`` ids from position ``start`` of the shard, across sequences."""
        step, parts, end = BATCH_SEQUENCES * self.seq_len, [], start + count
        while start < end:
            flat = self.reader.get_batch(start // step).column(0).values.to_numpy(zero_copy_only=True)
            part = flat[start % step : start % step + end - start]
            parts.append(part)
            start += len(part)
        return parts[0] if len(parts) == 1 else np.concatenate(parts) if parts else np.zeros(0, self.dtype)


INDEX = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64())])


def write_tokens(docs: DataFrame, out: str, tokenizer_path: str, end_id: int = 1, seq_len: int = SEQ_LEN) -> DataFrame:
    """Encode ``doc_id, text`` into shards below ``out``; returns the manifest, one row per shard.

    Manifest: shard (ascending with doc_id), file, index_file, first_token (global), n_docs, n_tokens,
    n_sequences. Extra columns of ``docs`` are ignored.
    """

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        name, writer, index, sink, at, n_docs = f"{out}/shard-{TaskContext.get().partitionId():06d}-{uuid.uuid4().hex}", None, None, None, 0, 0
        encoder = end = None
        for batch in batches:
            if not batch.num_rows:
                continue
            if writer is None:
                encoder = encoder_of(tokenizer_path)
                end = array(encoder.code, [end_id]).tobytes()
                writer = ShardWriter(f"{name}.arrow", encoder.dtype, seq_len)
                fs, path = open_fs(f"{name}.docs.arrow")
                index = pa.ipc.new_file(sink := fs.open_output_stream(path), INDEX)
            for i in range(0, batch.num_rows, 512):
                part = batch.slice(i, 512)
                sizes = []
                for ids in encoder.encode([t or "" for t in part.column(1).to_pylist()]):
                    writer.add(ids + end)
                    sizes.append(len(ids) // encoder.dtype.itemsize + 1)
                n = np.array(sizes, "i8")
                index.write_batch(pa.record_batch([part.column(0), pa.array(at + np.cumsum(n) - n), pa.array(n)], schema=INDEX))
                at += int(n.sum())
                n_docs += len(n)
        if writer is not None:
            writer.close()
            index.close()
            sink.close()
            yield pa.RecordBatch.from_pydict({"part": [TaskContext.get().partitionId()], "file": [f"{name}.arrow"], "index_file": [f"{name}.docs.arrow"], "n_docs": [n_docs], "n_tokens": [writer.tokens], "n_sequences": [writer.sequences]})

    rows_in = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    dealt = rows_in.repartitionByRange("doc_id", F.xxhash64("text")).sortWithinPartitions("doc_id", F.xxhash64("text"), "text")
    rows = dealt.mapInArrow(encode, "part long, file string, index_file string, n_docs long, n_tokens long, n_sequences long")
    with small_batches(docs.sparkSession):
        shards = save(rows, f"{out}/manifest-parts")
    order = Window.orderBy("part")
    before = F.coalesce(F.sum("n_tokens").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return save(shards.select((F.row_number().over(order) - 1).alias("shard"), "file", "index_file", before.alias("first_token"), "n_docs", "n_tokens", "n_sequences"), f"{out}/manifest")


def read_documents(manifest: DataFrame) -> DataFrame:
    """Per document of the shards: doc_id, start (global), n_tokens, ids_crc32."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                shard = TokenFile(row["file"])
                fs, path = open_fs(row["index_file"])
                with fs.open_input_file(path) as source:
                    for part in (index := pa.ipc.open_file(source)).schema and (index.get_batch(k) for k in range(index.num_record_batches)):
                        starts, counts = part.column(1).to_pylist(), part.column(2).to_pylist()
                        crc = [zlib.crc32(shard.tokens(s, n).astype("<u4").tobytes()) for s, n in zip(starts, counts, strict=True)]
                        yield pa.RecordBatch.from_arrays([part.column(0), pa.array([row["first_token"] + s for s in starts], pa.int64()), part.column(2), pa.array(crc, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    shards = max(1, manifest.count())
    return manifest.select("shard", "file", "index_file", "first_token").repartitionByRange(shards, "shard").mapInArrow(read, "doc_id long, start long, n_tokens long, ids_crc32 long")


def token_output(docs: DataFrame, tokenizer_path: str | None = None, end_id: int = 1, seq_len: int = SEQ_LEN) -> DataFrame:
    """Write ``docs`` and read them back: doc_id, start, n_tokens, ids_crc32."""
    if tokenizer_path is None:
        from semkeys import _tokenizer_assets

        tokenizer_path = _tokenizer_assets.path("word_bpe_49k.json")
    out = new_path(docs.sparkSession, "tokens")
    return read_documents(write_tokens(docs, out, tokenizer_path, end_id, seq_len))


def op1_token_output(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All of ``documents`` through the word BPE, end id 1, read back from the files."""
    return token_output(spark.read.parquet(f"{sf_dir}/documents.parquet"))
