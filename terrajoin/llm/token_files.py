"""Token ids in files of independent zstandard frames.

A shard holds the documents of one range of ids in ascending order, one frame each. Behind the frames stand a skippable
frame with the ids of the documents and the width of a token, and a seek table as a second skippable frame: the
compressed size, the plain size and a checksum (low 32 bits of XXH64 of the plain bytes) of every frame. A reader takes
the tail of a file and then decompresses only the documents it is asked for.

Nulls and empty texts are encoded as the end id alone. Rows without an id come first. Repeated rows are all written,
those with equal ids in the order of a hash of their texts and then the texts. An empty table gives no shard and an
empty result. Very long texts make a long frame of their own. Other columns are ignored.
"""

from __future__ import annotations

import contextlib
import json
import os
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
import xxhash
import zstandard
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .chunks import HASHED, WordTable, gather, word_places
from .common import held, new_folder, slices, stash, task_memory, texts

#: Fixed values of the seekable zstandard format, and the skippable frame that holds the index of documents.
SEEK_FRAME, SEEK_MAGIC, INDEX_FRAME = 0x184D2A5E, 0x8F92EAB1, 0x184D2A50
NO_ID = -(1 << 63)
#: Words whose case, normal form and cutting are the same in every version of Unicode.
PLAIN = regex.compile("[!-~\u00a1-\u012f\u0132-\u02af]+").fullmatch


class WordEncoder:
    """Ids of whole texts by a tokenizers file, remembered by words between ASCII white space.

    White space only separates for this kind of tokenizer, so a text's ids are those of its words one after another.
    The words of many texts are hashed at once, and the ids of those known are gathered from a table. A new word of
    plain Latin characters is put in lower case and cut to the pieces that the tokenizer would make of it; new pieces
    are encoded many at a time, and the end-of-word tokens tell where each one stops. Any other word goes to the
    library as it is. Words of more than ``HASHED`` bytes are never looked up by hash; the bytes of the others are compared
    with those of the word that was learnt.
    """

    def __init__(self, path: str, end_id: int, most: int = 1_000_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.encoder = Tokenizer.from_file(path)
        self.encoder.encode_special_tokens = False
        size = self.encoder.get_vocab_size()
        self.dtype = np.dtype("<u2") if size <= 1 << 16 else np.dtype("<u4")
        self.end = np.array([end_id], self.dtype)
        self.table, self.pieces = WordTable(self.dtype, most), {}
        with open(path, encoding="utf-8") as f:
            model = json.load(f)
        suffix = model["model"].get("end_of_word_suffix")
        self.last = np.zeros(size, bool)
        for token, i in model["model"]["vocab"].items():
            self.last[i] = bool(suffix) and token.endswith(suffix)
        kinds = [n["type"] for n in (model.get("normalizer") or {}).get("normalizers", [])]
        split = [p for p in (model.get("pre_tokenizer") or {}).get("pretokenizers", []) if p["type"] == "Split"]
        known = bool(suffix) and kinds == ["NFC", "Replace", "Lowercase"] and len(split) == 1 and split[0]["invert"]
        self.split = regex.compile(split[0]["pattern"]["Regex"]).findall if known else None
        # strings of special tokens are found before words are cut, so texts that hold one are encoded whole
        self.special = tuple(t.content.encode() for t in self.encoder.get_added_tokens_decoder().values())

    def ids_of(self, text: str) -> np.ndarray:
        return np.array(self.encoder.encode_batch_fast([text], add_special_tokens=False)[0].ids, self.dtype)

    def word_ids(self, words: list[bytes]) -> list[bytes]:
        """Packed ids of words."""
        if len(self.pieces) > 200_000:
            self.pieces = {}
        pieces, split, width = self.pieces, self.split, self.dtype.itemsize
        out, parts, new = [b""] * len(words), [], {}
        for k, w in enumerate(words):
            text = w.decode()
            if not split or not PLAIN(text):
                out[k] = self.ids_of(text).tobytes()
                continue
            text = text.lower()
            if text.isalpha():
                ids = pieces.get(text)
                if ids is not None:
                    out[k] = ids
                    continue
                ps = (text,)
            else:
                ps = split(text)
            parts.append((k, ps))
            for p in ps:
                if p not in pieces:
                    new[p] = None
        new = list(new)
        for at in range(0, len(new), 4096):
            some = new[at : at + 4096]
            ids = self.ids_of(" ".join(some))
            ends = (np.flatnonzero(self.last[ids]) + 1) * width
            raw, first = ids.tobytes(), 0
            for piece, end in zip(some, ends.tolist(), strict=True):
                pieces[piece] = raw[first:end]
                first = end
        for k, ps in parts:
            out[k] = pieces[ps[0]] if len(ps) == 1 else b"".join([pieces[p] for p in ps])
        return out

    def encode_all(self, whole: list, block: int = 2 << 20) -> list[np.ndarray]:
        """Ids of each text with the end id; texts are taken together up to about ``block`` bytes."""
        out: list[np.ndarray] = []
        some: list[bytes] = []
        size = 0
        for text in whole:
            raw = (text or "").encode()
            if any(s in raw for s in self.special):
                out += self._block(some)
                out.append(np.concatenate([self.ids_of(text), self.end]))
                some, size = [], 0
                continue
            some.append(raw)
            size += len(raw)
            if size > block:
                out += self._block(some)
                some, size = [], 0
        return out + self._block(some)

    def _block(self, docs: list[bytes]) -> list[np.ndarray]:
        if not docs:
            return []
        line = b" " + b" ".join(docs) + b" " * (HASHED + 8)
        raw = np.frombuffer(line, np.uint8)
        starts, ends = word_places(raw)
        ids, counts = gather(self.table, line, raw, starts, ends, self.word_ids)
        # a document's end id stands behind its last word
        edges = np.searchsorted(starts, 1 + np.cumsum([0] + [len(d) + 1 for d in docs]))
        behind = np.concatenate([[0], np.cumsum(counts)])
        return [np.concatenate([ids[a:b], self.end]) for a, b in zip(behind[edges[:-1]].tolist(), behind[edges[1:]].tolist(), strict=True)]


def encoder(path: str, end_id: int) -> WordEncoder:
    """The worker's encoder; its table serves all tasks of a stage that run in it."""
    return held(("words", path, end_id), lambda: WordEncoder(path, end_id))


class ShardWriter:
    """Writes one shard to a name of its own and moves it into place when it is whole, so a repeated task is harmless."""

    def __init__(self, uri: str, width: int, level: int = 1):
        self.system, self.path = fs.FileSystem.from_uri(uri)
        self.part = f"{self.path}.{TaskContext.get().taskAttemptId() if TaskContext.get() else os.getpid()}.part"
        self.system.create_dir(os.path.dirname(self.path), recursive=True)
        self.out, self.width = self.system.open_output_stream(self.part), width
        self.compress = zstandard.ZstdCompressor(level=level, write_checksum=True).compress
        self.ids, self.seek, self.tokens = [], [], 0

    def add(self, doc_id: int | None, packed: bytes) -> None:
        frame = self.compress(packed)
        self.out.write(frame)
        self.ids.append(NO_ID if doc_id is None else doc_id)
        self.seek.append((len(frame), len(packed), xxhash.xxh64_intdigest(packed) & 0xFFFFFFFF))
        self.tokens += len(packed) // self.width

    def close(self) -> None:
        index = struct.pack("<I", self.width) + np.array(self.ids, "<i8").tobytes()
        self.out.write(struct.pack("<II", INDEX_FRAME, len(index)) + index)
        table = np.array(self.seek, "<u4").tobytes() + struct.pack("<IBI", len(self.seek), 0x80, SEEK_MAGIC)
        self.out.write(struct.pack("<II", SEEK_FRAME, len(table)) + table)
        self.out.close()
        self.system.move(self.part, self.path)


class ShardReader:
    """Random access to the documents of a shard."""

    def __init__(self, uri: str):
        system, path = fs.FileSystem.from_uri(uri)
        self.file = system.open_input_file(path)
        size = self.file.size()
        count, flags, magic = struct.unpack("<IBI", self.file.read_at(9, size - 9))
        if magic != SEEK_MAGIC or flags != 0x80:
            raise ValueError(f"{path} has no seek table")
        at = size - 9 - 12 * count
        self.seek = np.frombuffer(self.file.read_at(12 * count, at), "<u4").reshape(count, 3)
        index = self.file.read_at(4 + 8 * count, at - 8 - 4 - 8 * count)
        self.dtype = np.dtype(f"<u{struct.unpack_from('<I', index)[0]}")
        self.doc_ids = np.frombuffer(index, "<i8", offset=4)
        self.starts = np.concatenate([[0], np.cumsum(self.seek[:, 0], dtype=np.int64)])
        self.plain = zstandard.ZstdDecompressor().decompress

    def __len__(self) -> int:
        return len(self.seek)

    def _open(self, k: int, frame: bytes) -> np.ndarray:
        raw = self.plain(frame, max_output_size=int(self.seek[k, 1]))
        if len(raw) != self.seek[k, 1] or xxhash.xxh64_intdigest(raw) & 0xFFFFFFFF != self.seek[k, 2]:
            raise ValueError(f"frame {k} is damaged")
        return np.frombuffer(raw, self.dtype)

    def tokens(self, k: int) -> np.ndarray:
        """Ids of the document at place ``k``; only its frame is read."""
        return self._open(k, self.file.read_at(int(self.seek[k, 0]), int(self.starts[k])))

    def find(self, doc_id: int) -> list[np.ndarray]:
        a, b = np.searchsorted(self.doc_ids, [doc_id, doc_id + 1])
        return [self.tokens(k) for k in range(a, b)]

    def scan(self, block: int = 4 << 20) -> Iterator[tuple[int | None, np.ndarray]]:
        """All documents in order, in reads of about ``block`` bytes."""
        k = 0
        while k < len(self):
            end = max(k + 1, int(np.searchsorted(self.starts, self.starts[k] + block, "right")) - 1)
            raw = self.file.read_at(int(self.starts[end] - self.starts[k]), int(self.starts[k]))
            for i in range(k, end):
                a = int(self.starts[i] - self.starts[k])
                doc_id = int(self.doc_ids[i])
                yield None if doc_id == NO_ID else doc_id, self._open(i, raw[a : a + int(self.seek[i, 0])])
            k = end

    def close(self) -> None:
        self.file.close()


def write_tokens(docs: DataFrame, folder: str, tokenizer_path: str, end_id: int = 1, shards: int | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Write shards in ascending order of ids; returns (shard, path, n_docs, n_tokens, start) of each.

    One shuffle by ranges of ids brings the texts in order; each partition becomes a shard.
    """
    spark = docs.sparkSession
    shards = shards or int(spark.conf.get("spark.sql.shuffle.partitions"))
    tie = F.xxhash64("text")
    ordered = texts(docs, id_col, text_col).withColumn("tie", tie).repartitionByRange(shards, "doc_id", "tie").sortWithinPartitions("doc_id", "tie", "text")

    def write(batches):
        with task_memory():
            yield from written(batches)

    def written(batches):
        out, n, path, shard = None, 0, "", TaskContext.get().partitionId()
        enc = encoder(tokenizer_path, end_id)
        for batch in batches:
            for part in slices(batch):
                if out is None:
                    path = f"{folder}/tokens-{shard:06d}.zst"
                    out = ShardWriter(path, enc.dtype.itemsize)
                packed = enc.encode_all(part.column(1).to_pylist())
                for doc_id, p in zip(part.column(0).to_pylist(), packed, strict=True):
                    out.add(doc_id, p.tobytes())
                n += part.num_rows
        if out is not None:
            out.close()
            yield pa.RecordBatch.from_arrays([pa.array([shard], pa.int64()), pa.array([path]), pa.array([n], pa.int64()), pa.array([out.tokens], pa.int64())], names=["shard", "path", "n_docs", "n_tokens"])

    made = stash(ordered.select("doc_id", "text").mapInArrow(write, "shard long, path string, n_docs long, n_tokens long"), "manifest")
    before = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    return made.withColumn("start", F.coalesce(F.sum("n_tokens").over(before), F.lit(0).cast("long")))


def read_tokens(manifest: DataFrame, shards: int | None = None) -> DataFrame:
    """doc_id, start, n_tokens and ids_crc32 of every document in the shards of a manifest, one task a shard."""
    shards = shards or int(manifest.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def read(batches):
        for batch in batches:
            for path, start in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                rows: list = []
                with contextlib.closing(ShardReader(path)) as reader:
                    for doc_id, ids in reader.scan():
                        rows.append((doc_id, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes())))
                        start += len(ids)
                columns = list(zip(*rows, strict=True)) or [(), (), (), ()]
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    spread = manifest.select("path", "start", "shard").repartitionByRange(shards, "shard").select("path", "start")
    return spread.mapInArrow(read, "doc_id long, start long, n_tokens long, ids_crc32 long")


def token_round_trip(docs: DataFrame, tokenizer_path: str, end_id: int = 1, folder: str | None = None) -> DataFrame:
    """Write the corpus as token files and report every document from the files."""
    folder = folder or new_folder(docs.sparkSession, "tokens")
    return read_tokens(write_tokens(docs, folder, tokenizer_path, end_id))
