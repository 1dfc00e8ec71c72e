"""Token ids in files of length-delimited binary records, with a separate index of offsets.

A data file is a run of records. A record is: payload length (unsigned 64-bit), masked checksum of
that length, payload, masked checksum of the payload (both unsigned 32-bit; everything is little
endian). The checksum is zlib's CRC-32, masked as MASK says. A payload is a flag (1 if the document
has an id), the id (signed 64-bit), the width of an id in bytes (2 or 4) and the token ids. The
index file has a fixed 32 bytes for each record: offset, payload length, flag, id.

Files are made where executors run, under names no other attempt uses; the table that lists them
holds only what finished tasks reported, so a lost executor or a second attempt leaves no trace in
what is read. Documents come in ascending order of id (null first; rows that share an id by the digest of their text).

Odd rows: a null or empty text is a record of the end id alone; repeated rows are a record each; an
empty table gives no file and no rows.
"""

from __future__ import annotations

import os
import struct
import sys
import uuid
import zlib
from array import array
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import scratch
from . import pretokens
from .slices import mapped

MASK = 0xA282EAD8  # fixed value: added after rotating a checksum right by 15 bits
HEAD, INDEX = struct.Struct("<BqB"), struct.Struct("<QQQq")
#: Pieces in one call of the library.
TOGETHER = 400
#: Characters of the texts that are encoded together.
CHARS = 9_000_000
#: Bytes of input of a file, by the plan's own estimate.
FILE_BYTES = 1 << 29
MANIFEST = "part int, data string, index string, records long, ids long"


def masked(crc: int) -> int:
    return (((crc >> 15) | (crc << 17)) + MASK) & 0xFFFFFFFF


def framed(payload: bytes) -> bytes:
    size = struct.pack("<Q", len(payload))
    return b"".join((size, struct.pack("<I", masked(zlib.crc32(size))), payload, struct.pack("<I", masked(zlib.crc32(payload)))))


def unframed(stream, chunk: int = 1 << 22) -> Iterator[bytes]:
    """Payloads of a stream of records, read in chunks; a wrong length or checksum is an error."""
    held = b""
    at = 0
    while True:
        while len(held) - at < 12 or len(held) - at < 16 + struct.unpack_from("<Q", held, at)[0]:
            more = stream.read(chunk)
            if not more:
                if len(held) - at:
                    raise ValueError("the file ends within a record")
                return
            held, at = held[at:] + more, 0
            if len(held) >= 12:
                check_length(held, at)
        check_length(held, at)
        n = struct.unpack_from("<Q", held, at)[0]
        payload = held[at + 12 : at + 12 + n]
        if struct.unpack_from("<I", held, at + 12 + n)[0] != masked(zlib.crc32(payload)):
            raise ValueError("a payload's checksum is wrong")
        at += 16 + n
        yield payload


def check_length(held: bytes, at: int) -> None:
    if struct.unpack_from("<I", held, at + 8)[0] != masked(zlib.crc32(held[at : at + 8])):
        raise ValueError("a length's checksum is wrong")


def read_at(stream, offset: int, length: int) -> bytes:
    """One record by its place in the index, for reads in shuffled order."""
    stream.seek(offset)
    return next(unframed(_Part(stream, 16 + length)))


class _Part:
    def __init__(self, stream, left: int) -> None:
        self.stream, self.left = stream, left

    def read(self, n: int) -> bytes:
        got = self.stream.read(min(n, self.left))
        self.left -= len(got)
        return got


def payload_of(doc_id: int | None, ids: bytes, width: int) -> bytes:
    return HEAD.pack(doc_id is not None, doc_id or 0, width) + ids


def index_entry(offset: int, length: int, doc_id: int | None) -> bytes:
    return INDEX.pack(offset, length, doc_id is not None, doc_id or 0)


def opened(payload: bytes) -> tuple[int | None, np.ndarray]:
    """Document id and token ids (unsigned 32-bit) of a payload."""
    flag, doc_id, width = HEAD.unpack_from(payload)
    return (doc_id if flag else None), np.frombuffer(payload, f"<u{width}", offset=HEAD.size).astype("<u4")


class LibraryEncoder:
    """The tokenizers library, asked once for each stretch of text that the pre-tokenizer surely cuts out."""

    def __init__(self, path: str) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        self.width = 2 if self.tokenizer.get_vocab_size() <= 1 << 16 else 4
        # Letters of a token of byte-level BPE stand for its bytes.
        self.bytes_of = np.array([len(self.tokenizer.id_to_token(i) or "") for i in range(self.tokenizer.get_vocab_size())])
        self.memo = pretokens.Memo(self.learn, [t.content for t in self.tokenizer.get_added_tokens_decoder().values()], f"<u{self.width}")

    def packed(self, ids: list[int]) -> bytes:
        packed = array("H" if self.width == 2 else "I", ids)
        if sys.byteorder == "big":
            packed.byteswap()
        return packed.tobytes()

    def learn(self, pieces: list[str]) -> list[bytes]:
        """Ids of each piece. Pieces that begin with a space are encoded many at a time, as the text they
        make together, which the pre-tokenizer cuts before each of them; the bytes of the tokens tell whose they are."""
        spaced = [k for k, p in enumerate(pieces) if p[0] == " "]
        out: list[bytes] = [b""] * len(pieces)
        groups = [spaced[lo : lo + TOGETHER] for lo in range(0, len(spaced), TOGETHER)]
        for group, e in zip(groups, self.tokenizer.encode_batch_fast(["".join([pieces[k] for k in g]) for g in groups], add_special_tokens=False), strict=True):
            ids = e.ids
            ends = np.cumsum(self.bytes_of[ids])
            cut = np.searchsorted(ends, np.cumsum([len(pieces[k].encode()) for k in group])) + 1
            if cut[-1] != len(ids):
                raise ValueError("the tokens do not cover their text")
            raw, lo = self.packed(ids), 0
            for k, hi in zip(group, (cut * self.width).tolist(), strict=True):
                out[k], lo = raw[lo:hi], hi
        alone = [k for k, p in enumerate(pieces) if p[0] != " "]
        for k, e in zip(alone, self.tokenizer.encode_batch_fast([pieces[k] for k in alone], add_special_tokens=False), strict=True):
            out[k] = self.packed(e.ids)
        return out

    def encode(self, texts: list[str]) -> list[bytes]:
        return self.memo.encode(texts, lambda t: self.packed(self.tokenizer.encode(t, add_special_tokens=False).ids))


@lru_cache(maxsize=2)
def encoder(path: str) -> LibraryEncoder:
    return LibraryEncoder(path)


def _blocks(batches: Iterator[pd.DataFrame]) -> Iterator[tuple[list[int | None], list[str]]]:
    """Ids and texts in runs of CHARS characters or a little more, so that few words are asked for twice."""
    ids, texts, held = [], [], 0
    for pdf in batches:
        for doc_id, none, text in zip(pdf["doc_id"].tolist(), pdf["doc_id"].isna().tolist(), pdf["text"].tolist(), strict=True):
            ids.append(None if none else int(doc_id))
            texts.append(text or "")
            held += len(texts[-1])
            if held >= CHARS:
                yield ids, texts
                ids, texts, held = [], [], 0
    if ids:
        yield ids, texts


def write_records(docs: DataFrame, tokenizer: str, folder: str, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Encode every whole text, append ``end_id`` and write the files below ``folder``; returns their table.

    A row for each file: part (files in order of part hold ascending ids), data, index, records, ids.
    """

    def write(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyarrow import fs
        from pyspark import TaskContext

        enc, part = encoder(tokenizer), TaskContext.get().partitionId()
        store, base = fs.FileSystem.from_uri(folder)
        name = f"{base}/part-{part:06d}-{uuid.uuid4().hex}"
        end, data, index, at, records, ids = enc.packed([end_id]), None, None, 0, 0, 0
        for doc_ids, texts in _blocks(batches):
            if data is None:
                store.create_dir(base, recursive=True)
                data, index = store.open_output_stream(f"{name}.records"), store.open_output_stream(f"{name}.index")
            for doc_id, raw in zip(doc_ids, enc.encode(texts), strict=True):
                payload = payload_of(doc_id, raw + end, enc.width)
                data.write(framed(payload))
                index.write(index_entry(at, len(payload), doc_id))
                at, records, ids = at + 16 + len(payload), records + 1, ids + (len(raw) + len(end)) // enc.width
        if data is not None:
            data.close()
            index.close()
            yield pd.DataFrame({"part": [part], "data": [f"{name}.records"], "index": [f"{name}.index"], "records": [records], "ids": [ids]})

    spark = docs.sparkSession
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    size = int(str(rows._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    files = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-size // FILE_BYTES) if size < 1 << 60 else 0)
    # Rows of one id, null or not, lie in order of their text's digest and, where that is equal too, in as many files as it takes.
    by = ["doc_id", F.xxhash64("text"), F.monotonically_increasing_id()]
    ordered = rows.repartitionByRange(files, *by).sortWithinPartitions(*by)
    return scratch.written(mapped(ordered, write, MANIFEST), "record-files")[0]


def read_records(files: DataFrame, folder: str) -> DataFrame:
    """A row for each record of the files: doc_id, start (ids before it in all files), n_tokens, ids_crc32."""
    before = F.coalesce(F.sum("ids").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))

    def read(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyarrow import fs

        store, _ = fs.FileSystem.from_uri(folder)
        for pdf in batches:
            for data, start in zip(pdf["data"], pdf["start"], strict=True):
                rows = []
                with store.open_input_stream(data) as stream:
                    for payload in unframed(stream):
                        doc_id, ids = opened(payload)
                        rows.append((doc_id, start, len(ids), zlib.crc32(ids.tobytes())))
                        start += len(ids)
                        if len(rows) == 20_000:
                            yield _frame(rows)
                            rows = []
                if rows:
                    yield _frame(rows)

    placed = files.withColumn("start", before.cast("long")).select("data", "start")
    n = max(1, int(files.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return placed.repartition(n).mapInPandas(read, "doc_id long, start long, n_tokens long, ids_crc32 long")


def _frame(rows: list[tuple]) -> pd.DataFrame:
    out = pd.DataFrame(rows, columns=["doc_id", "start", "n_tokens", "ids_crc32"])
    return out.assign(doc_id=pd.array([r[0] for r in rows], "Int64"))


def written_and_read(spark: SparkSession, docs: DataFrame, tokenizer: str) -> DataFrame:
    folder = scratch.new_path(spark, "records")
    return read_records(write_records(docs, tokenizer, folder), folder)
