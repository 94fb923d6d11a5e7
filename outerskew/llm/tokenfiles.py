"""Token ids in binary shards: independent zstandard frames, a document index and a trailing seek table.

A shard is a sequence of zstandard frames with content checksums, each with the ids of a few whole documents
(little-endian unsigned, 2 bytes if the vocabulary allows, else 4), then a skippable frame with the document
index, then a skippable frame in the public seekable layout: compressed size, size and checksum of each frame,
and a 9-byte footer.  A reader takes the footer, the seek table and the index, and decompresses only the frames of
the documents it wants.  Documents are dealt to shards by ranges of their ids, so texts are shuffled once and
tokenised where they are written.  A task writes
under a name of its own and then moves its shard into place, so a repeated task does no harm.
"""

from __future__ import annotations

import json
import os
import re
import struct
import uuid
import zlib
from functools import lru_cache

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from outerskew.llm.common import fresh_dir

END_ID = 2
#: Bytes of ids after which a frame is closed.
FRAME_BYTES = 1 << 16
#: Pieces of text that an encoder keeps; beyond them it starts anew.
CACHED = 1_200_000
#: Characters that are encoded at once.
BULK = 4_000_000
#: Bytes of text in a shard of a large table, and the least in one of a small table that all cores should share.
SHARD_BYTES, SMALL_SHARD_BYTES = 128 << 20, 1 << 20
# Fixed values of the seekable layout: magic numbers of a skippable frame and of the footer.
SKIPPABLE, INDEX_FRAME, SEEKABLE = 0x184D2A5E, 0x184D2A5D, 0x8F92EAB1


def filesystem(path: str):
    """(pyarrow file system, path in it) of a path or URI."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(path) if re.match(r"\w+:/", path) else (fs.LocalFileSystem(), path)


class ShardWriter:
    """Writes documents' ids in order; close() writes the index and the seek table."""

    def __init__(self, stream, width: int):
        self.stream, self.dtype, self.width = stream, np.dtype(f"<u{width}"), width
        self.frames: list[tuple[int, int, int]] = []
        self.docs: list[tuple[int | None, int]] = []
        self.pending: list[bytes] = []
        self.size = 0
        self.packer = zstandard.ZstdCompressor(level=3, write_checksum=True, write_content_size=True)

    def add(self, doc_id: int | None, ids: bytes) -> None:
        self.docs.append((doc_id, len(ids) // self.width))
        self.pending.append(ids)
        self.size += len(ids)
        if self.size >= FRAME_BYTES:
            self._flush()

    def _flush(self) -> None:
        raw = b"".join(self.pending)
        packed = self.packer.compress(raw)
        self.stream.write(packed)
        self.frames.append((len(packed), len(raw), xxhash.xxh64_intdigest(raw) & 0xFFFFFFFF))
        self.pending, self.size = [], 0

    def close(self) -> None:
        if self.pending:
            self._flush()
        index = struct.pack("<BI", self.width, len(self.docs)) + np.array([d or 0 for d, _ in self.docs], "<i8").tobytes() + np.array([n for _, n in self.docs], "<u4").tobytes() + bytes(d is None for d, _ in self.docs)
        index = self.packer.compress(index)
        self.stream.write(struct.pack("<II", INDEX_FRAME, len(index)) + index)
        body = b"".join(struct.pack("<III", *f) for f in self.frames) + struct.pack("<IBI", len(self.frames), 0x80, SEEKABLE)
        self.stream.write(struct.pack("<II", SKIPPABLE, len(body)) + body)


class ShardReader:
    """Random access to a shard through a file object with seek() and read()."""

    def __init__(self, f, size: int):
        self.f = f
        n, flags, magic = struct.unpack("<IBI", self._at(size - 9, 9))
        if magic != SEEKABLE or not flags & 0x80:
            raise ValueError("no seek table with checksums")
        table_at = size - 17 - 12 * n
        head = self._at(table_at, 8 + 12 * n)
        if struct.unpack_from("<II", head) != (SKIPPABLE, 12 * n + 9):
            raise ValueError("bad seek table")
        self.frames = np.frombuffer(head, "<u4", 3 * n, 8).reshape(n, 3).astype(np.int64)
        self.frame_at = np.r_[0, np.cumsum(self.frames[:, 0])]
        self.byte_at = np.r_[0, np.cumsum(self.frames[:, 1])]
        at = int(self.frame_at[-1])
        magic, length = struct.unpack("<II", self._at(at, 8))
        if magic != INDEX_FRAME or at + 8 + length != table_at:
            raise ValueError("bad document index")
        index = zstandard.ZstdDecompressor().decompress(self._at(at + 8, length))
        self.width, count = struct.unpack_from("<BI", index)
        ids = np.frombuffer(index, "<i8", count, 5)
        nulls = np.frombuffer(index, np.uint8, count, 5 + 12 * count)
        self.doc_ids = [None if z else i for i, z in zip(ids.tolist(), nulls.tolist())]
        self.n_tokens = np.frombuffer(index, "<u4", count, 5 + 8 * count).astype(np.int64)
        self.token_at = np.r_[0, np.cumsum(self.n_tokens)]
        self.last: tuple[int, bytes] = (-1, b"")

    def _at(self, at: int, n: int) -> bytes:
        self.f.seek(at)
        return self.f.read(n)

    def frame(self, k: int) -> bytes:
        if self.last[0] != k:
            raw = zstandard.ZstdDecompressor().decompress(self._at(int(self.frame_at[k]), int(self.frames[k, 0])))
            if xxhash.xxh64_intdigest(raw) & 0xFFFFFFFF != self.frames[k, 2]:
                raise ValueError(f"checksum of frame {k} differs")
            self.last = (k, raw)
        return self.last[1]

    def ids(self, k: int) -> np.ndarray:
        """Ids of the k-th document, from the one frame that holds it."""
        at = int(self.token_at[k]) * self.width
        frame = int(np.searchsorted(self.byte_at, at, "right")) - 1
        raw = self.frame(min(frame, len(self.frames) - 1))
        lo = at - int(self.byte_at[frame])
        return np.frombuffer(raw, f"<u{self.width}", int(self.n_tokens[k]), lo)


#: Marks that are cut off a new word's end, if a letter stands before them.
MARKS = "!#$%&*+,-./:;<=>?@^_|~)]}"
_PIECES = re.compile(r"(?<=\S)(?=[ \n]\S)")


class CachedEncoder:
    """Encodes texts with the tokenizers library, in pieces that are encoded once while a bounded table holds them.

    The byte-level pattern begins a new pretoken at every blank or line end that stands alone between two other characters, and
    nothing to its right depends on what is left of it; so texts are cut there.  Added tokens hold no white space, so
    no cut goes through one; a tokenizer where they could (or that has a normalizer) gets whole texts.  New
    pieces are encoded as one long text, and told apart again by the number of bytes that each id stands for.
    """

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        size = self.tokenizer.get_vocab_size()
        self.width = 2 if size <= 1 << 16 else 4
        self.dtype = f"<u{self.width}"
        plan = json.loads(self.tokenizer.to_str())
        added = plan["added_tokens"]
        byte_level = plan["normalizer"] is None and plan["model"]["type"] == "BPE" and plan["pre_tokenizer"] == {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": plan["pre_tokenizer"].get("trim_offsets"), "use_regex": True}
        self.cut = byte_level and not any(a["lstrip"] or a["rstrip"] or a["single_word"] or any(c.isspace() for c in a["content"]) for a in added)
        self.added = re.compile("|".join(re.escape(a["content"]) for a in added)) if added else None
        # a byte-level vocabulary writes each byte as one character
        self.bytes_of = np.zeros(size, np.int64)
        for piece, i in self.tokenizer.get_vocab(with_added_tokens=False).items():
            self.bytes_of[i] = len(piece)
        for a in added:
            self.bytes_of[a["id"]] = len(a["content"].encode())
        self._clear()

    def _clear(self) -> None:
        """The table: pieces by number; piece k has the ids flat[at[k] : at[k] + n[k]]."""
        self.known: dict[str, int] = {}
        self.flat, self.used = np.zeros(1 << 16, self.dtype), 0
        self.at, self.n, self.pieces = np.zeros(1 << 14, np.int64), np.zeros(1 << 14, np.int64), 0

    def _whole(self, texts: list[str]) -> list[np.ndarray]:
        return [np.array(e.ids, self.dtype) for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _put(self, names: list[str], ids: np.ndarray, n: np.ndarray) -> None:
        """Names of pieces, their ids one after the other, and their numbers of ids."""
        while self.used + len(ids) > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        while self.pieces + len(n) > len(self.n):
            self.at, self.n = np.concatenate([self.at, np.zeros_like(self.at)]), np.concatenate([self.n, np.zeros_like(self.n)])
        self.flat[self.used : self.used + len(ids)] = ids
        self.at[self.pieces : self.pieces + len(n)] = self.used + np.cumsum(n) - n
        self.n[self.pieces : self.pieces + len(n)] = n
        self.known.update(zip(names, range(self.pieces, self.pieces + len(n))))
        self.used, self.pieces = self.used + len(ids), self.pieces + len(n)

    def _learn(self, names: list[str]) -> None:
        """Encode pieces: a name that begins with a line end stands for itself, any other for a blank and itself."""
        for lo in range(0, len(names), 1 << 14):
            part = names[lo : lo + (1 << 14)]
            units = [w if w[:1] == "\n" else " " + w for w in part]
            ids = self._whole(["x" + "".join(units)])[0]  # a letter, so that the first piece begins as all others
            head = int(np.searchsorted(np.cumsum(self.bytes_of[ids]), 1)) + 1
            ends = np.cumsum([len(u.encode("utf-8", "surrogatepass")) for u in units])
            edge = np.searchsorted(np.cumsum(self.bytes_of[ids[head:]]), ends) + 1
            self._put(part, ids[head:], np.diff(np.r_[0, edge]))

    def _find(self, names: list[str]) -> None:
        """Make all names known."""
        missing = {w for w in names if w not in self.known}
        stems, marks, cut = [], [], []
        for w in missing:
            stem = w.rstrip(MARKS)
            # a run of marks after a letter is a pretoken of its own
            if len(stem) < len(w) and "A" <= stem[-1:] < "\u0250" and stem[-1].isalpha() and not (self.added and self.added.search(w)):
                cut.append(w)
                stems.append(stem)
                marks.append(w[len(stem) :])
        self._learn(list((missing.difference(cut) | set(stems)) - self.known.keys()))
        new = [m for m in set(marks) if "\0" + m not in self.known]
        if new:
            got = self._whole(new)
            self._put(["\0" + m for m in new], np.concatenate(got), np.array(list(map(len, got))))
        if cut:
            both = np.empty(2 * len(cut), np.int64)
            both[::2] = np.fromiter(map(self.known.__getitem__, stems), np.int64, len(cut))
            both[1::2] = np.fromiter((self.known["\0" + m] for m in marks), np.int64, len(cut))
            self._put(cut, self._gather(both), self.n[both].reshape(-1, 2).sum(1))

    def _gather(self, k: np.ndarray) -> np.ndarray:
        """The ids of pieces, one after the other."""
        n = self.n[k]
        return self.flat[np.arange(int(n.sum())) + np.repeat(self.at[k] - (np.cumsum(n) - n), n)]

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        """Ids of whole texts.  Their pieces are made distinct by Arrow, so Python sees each once."""
        if not self.cut:
            return self._whole(texts)
        if self.pieces > CACHED or self.used > 16 * CACHED:
            self._clear()
        heads, bodies = [], []
        for t in texts:
            edges = [i for i in (t.find(" "), t.find("\n")) if i >= 0]
            # "\0" names what isn't a text's piece
            if not edges or "  " in t or "\n\n" in t or " \n" in t or "\n " in t or "\0" in t or t[0].isspace() or t[-1].isspace():
                heads.append(t)
                bodies.append(None)
            else:
                heads.append(t[: min(edges)])
                bodies.append(t[min(edges) :].replace("\n", " \n")[1:])
        split = pc.split_pattern(pa.array(bodies, pa.large_string()), " ")
        named = split.flatten().dictionary_encode()
        names, which, edge = named.dictionary.to_pylist(), named.indices.to_numpy(zero_copy_only=False), split.offsets.to_numpy()
        number = list(map(self.known.get, names))
        if None in number:
            new = [k for k, x in enumerate(number) if x is None]
            # other white space at a piece's edge: its texts can't be cut there
            bad = [k for k in new if names[k][:1].isspace() and (names[k][0] != "\n" or names[k][1:2].isspace()) or names[k][-1:].isspace()]
            for k in set((np.searchsorted(edge, np.flatnonzero(np.isin(which, bad)), "right") - 1).tolist()) if bad else ():
                heads[k], bodies[k] = texts[k], None
            odd = set(bad)
            new = [k for k in new if k not in odd]
            self._find([names[k] for k in new])
            for k in new:
                number[k] = self.known[names[k]]
                if len(names[k]) > 64:
                    del self.known[names[k]]
            for k in bad:
                number[k] = 0  # not used
        which = np.array(number, np.int64)[which]
        out = []
        for first, own, lo, hi in zip(self._in_parts(heads), bodies, edge.tolist(), edge[1:].tolist()):
            out.append(first if own is None else np.concatenate([first, self._gather(which[lo:hi])]))
        return out

    def _in_parts(self, texts: list[str]) -> list[np.ndarray]:
        """Texts with any white space, cut where that is allowed, by the library alone."""
        parts = [_PIECES.split(t) if len(t) > 64 else [t] for t in texts]
        distinct = dict.fromkeys(p for own in parts for p in own)
        names = list(distinct)
        for lo in range(0, len(names), 4096):
            distinct.update(zip(names[lo : lo + 4096], self._whole(names[lo : lo + 4096])))
        return [distinct[own[0]] if len(own) == 1 else np.concatenate([distinct[p] for p in own]) for own in parts]


@lru_cache(2)
def encoder(path: str) -> CachedEncoder:
    return CachedEncoder(path)


def _bulks(items, size: int):
    part, n = [], 0
    for x in items:
        part.append(x)
        n += len(x[1])
        if n >= size:
            yield part
            part, n = [], 0
    if part:
        yield part


def write_shards(docs: DataFrame, path: str, tokenizer: str, *, id_col="doc_id", text_col="text", shards: int | None = None) -> DataFrame:
    """Tokenise every whole text, write it with END_ID to shards under path in ascending id order, and return the manifest.

    The manifest has a row per shard, in order: (shard, file, n_docs, n_tokens, n_bytes).  It is the only thing that comes to the
    driver.  The number of shards follows from the bytes of text; rows are ranged by id and by a hash of the text, so that an id
    of very many rows has several shards.  Null texts are empty and give END_ID alone; null ids come first; repeated ids are ordered by
    that hash, then by their text; an empty table gives no shards; other columns are not read.  docs may not change meanwhile.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("t"))
    if shards is None:
        total = rows.agg(F.sum(F.octet_length("t"))).head()[0] or 0
        shards = max(-(-total // SHARD_BYTES), min(8 * spark.sparkContext.defaultParallelism, -(-total // SMALL_SHARD_BYTES)), 1)
    order = [F.col("doc_id").asc_nulls_first(), F.col("h").asc()]
    placed = rows.withColumn("h", F.xxhash64("t")).repartitionByRange(shards, *order).sortWithinPartitions(*order, "t").drop("h")

    def write(batches):
        enc = encoder(tokenizer)
        end = np.array([END_ID], enc.dtype).tobytes()
        fs, at = filesystem(path)
        fs.create_dir(at, recursive=True)
        own = f"{at}/.{uuid.uuid4().hex}.part"
        writer, shard, total = None, TaskContext.get().partitionId(), 0
        with fs.open_output_stream(own) as out:
            for b in batches:
                if not len(b):
                    continue
                if writer is None:
                    writer = ShardWriter(out, enc.width)
                ids = (None if pd.isna(i) else int(i) for i in b["doc_id"].astype("object"))
                for part in _bulks(zip(ids, b["t"]), BULK):
                    for (i, _), x in zip(part, enc.encode([t for _, t in part])):
                        writer.add(i, x.tobytes() + end)
                        total += len(x) + 1
            if writer is not None:
                writer.close()
        if writer is None:
            fs.delete_file(own)
            return
        final = f"shard-{shard:06d}.zst"
        size = fs.get_file_info(own).size
        fs.move(own, f"{at}/{final}")
        yield pd.DataFrame([(shard, final, len(writer.docs), total, size)], columns=["shard", "file", "n_docs", "n_tokens", "n_bytes"])

    made = placed.mapInPandas(write, "shard int, file string, n_docs long, n_tokens long, n_bytes long").collect()  # a row per shard
    made = sorted(made)
    return spark.createDataFrame(made, "shard int, file string, n_docs long, n_tokens long, n_bytes long")


def read_shards(spark: SparkSession, path: str, manifest: DataFrame) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) of every document, from the files; start counts the ids of all documents before."""
    rows, before = [], 0
    for r in manifest.orderBy("shard").collect():
        rows.append((r["shard"], r["file"], r["n_bytes"], before))
        before += r["n_tokens"]

    def read(batches):
        fs, at = filesystem(path)
        for b in batches:
            for file, size, start in zip(b["file"], b["n_bytes"], b["start"]):
                with fs.open_input_file(f"{at}/{file}") as f:
                    shard = ShardReader(f, int(size))
                    for lo in range(0, len(shard.doc_ids), 10_000):
                        ks = range(lo, min(lo + 10_000, len(shard.doc_ids)))
                        crc = [zlib.crc32(shard.ids(k).astype("<u4").tobytes()) for k in ks]
                        yield pd.DataFrame({"doc_id": pd.array([shard.doc_ids[k] for k in ks], "Int64"), "start": shard.token_at[ks.start : ks.stop] + int(start), "n_tokens": shard.n_tokens[ks.start : ks.stop], "ids_crc32": crc})

    files = spark.createDataFrame(rows, "shard int, file string, n_bytes long, start long").repartition(max(1, len(rows)), "shard")
    return files.mapInPandas(read, "doc_id long, start long, n_tokens long, ids_crc32 long")


def token_file_digests(docs: DataFrame, tokenizer: str, **options) -> DataFrame:
    """Write docs to new shards in the shared folder and return what the files hold."""
    path = fresh_dir(docs.sparkSession, "token-shards")
    manifest = write_shards(docs, path, tokenizer, **options)
    return read_shards(docs.sparkSession, path, manifest)
