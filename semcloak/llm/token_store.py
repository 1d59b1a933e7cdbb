"""Token ids in a binary file format coded by a static range asymmetric numeral system.

File format: Parquet rows, one per segment of a part, parts and segments in ascending id order. A segment has its
frequency table (2^SCALE slots over the ids that occur in it, deflated) and blocks of whole documents, each block with the
number of ids before it in the part, its number of ids, the CRC-32 of its data, and data::

    header   magic 'RAN1', lanes, steps, tokens, documents, checkpoint interval (little-endian uint32)
    docs     per document: id (int64), then null flags (a byte each), then numbers of tokens (uint32)
    points   per checkpoint: word offset (uint32) and the lanes' states (uint64)
    words    32-bit renormalisation words

Symbols are laid out step by step over the lanes; every lane is a coder of its own, and all lanes of all blocks
of a segment share the segment's table. Decoding can begin at any checkpoint of any block, so blocks and spans within
blocks decode in parallel. A writing task holds one segment's ids (SEGMENT_TOKENS, or one document if that has more).

Parts are ranges of id, then of a text's first PLACE characters, its hash and the partition it comes from, so that rows that share an id,
or are copies of one row, need not stand in one part.

Cases: null and empty texts have the end id alone; repeated ids are ordered by the text's first PLACE characters, then by a hash of the
text; null ids come first; an empty table writes no block; extra columns are ignored.
"""

from __future__ import annotations

import json
import struct
import unicodedata
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semcloak.llm import bytescan as bs
from semcloak.llm.common import table
from semcloak.runtime import write_table

SCALE = 20
LANES = 2048
BLOCK_TOKENS = 1 << 18
SEGMENT_TOKENS = 1 << 22
CHECKPOINT_STEPS = 64
#: Characters of a text that place it among rows of the same id.
PLACE = 16
_LOW = np.uint64(1 << 31)
_U = np.uint64
#: Words, and pieces of words, that a worker remembers.
_MEMO_MAX, _PIECES_MAX = 450_000, 350_000
#: The same where memory is shared with other steps: such memos also end with their task.
_LEAN = (150_000, 100_000)


class WordEncoder:
    """Ids of a text, word by word through bounded memos that live until another operator's task runs in the worker.

    Sound where the tokenizer's own file says that nothing joins across a space or line end: it drops white space, and
    its model sees the matches of one pattern in the normalised (composed, lower-case) text. Words of Latin
    characters are then cut by that pattern here and only pieces not met before go to the model; words with other
    characters, unprintable ones or an added token's string go through the whole tokenizer, as do all texts of other tokenizers.
    """

    def __init__(self, path: str):
        import regex
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.size = self.tokenizer.get_vocab_size()
        plan = json.loads(self.tokenizer.to_str())
        norm, pre = plan.get("normalizer") or {}, plan.get("pre_tokenizer") or {}
        norms, pres = norm.get("normalizers", []), pre.get("pretokenizers", [])
        self.splits = [x["type"] for x in norms] == ["NFC", "Replace", "Lowercase"] and [x["type"] for x in pres] == ["Split", "ByteLevel"] and pres[0]["behavior"] == "Removed" and pres[0]["invert"] and not pres[1]["add_prefix_space"] and not pres[1]["use_regex"] and norms[1]["pattern"] == {"Regex": "\\s+"}
        if self.splits:
            self.pattern = regex.compile(pres[0]["pattern"]["Regex"])
        self.added = [t["content"] for t in plan.get("added_tokens", [])]
        self.model = self.tokenizer.model
        self.letters = _byte_letters()
        self.pieces: dict[str, bytes] = {}
        self.most = (_MEMO_MAX, _PIECES_MAX)
        outer = self

        class Memo(dict):
            def __missing__(self, word: str) -> bytes:
                got = outer.word(word)
                if len(self) < outer.most[0]:
                    self[word] = got
                return got

        self.memo = Memo()
        bs.CACHES.append(self.forget)

    def forget(self) -> None:
        """Empty the memos: idle workers keep their memory, which other steps on the executor need."""
        self.memo.clear()
        self.pieces.clear()

    def _whole(self, text: str) -> bytes:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def word(self, word: str) -> bytes:
        if not word:
            return b""
        if not word.isascii():
            if max(word) >= "\u0250":
                return self._whole(word)
            word_ = unicodedata.normalize("NFC", word).lower()
        else:
            word_ = word.lower()
        if not word.isprintable() or "<" in word and any(t in word for t in self.added):
            return self._whole(word)
        out = b""
        for piece in self.pattern.findall(word_):
            got = self.pieces.get(piece)
            if got is None:
                text = piece if piece.isascii() else "".join([self.letters[b] for b in piece.encode()])
                got = np.array([t.id for t in self.model.tokenize(text)], "<u4").tobytes()
                if len(self.pieces) < self.most[1]:
                    self.pieces[piece] = got
            out += got
        return out

    def ids(self, text: str) -> bytes:
        """The ids as little-endian unsigned 32-bit integers."""
        if not self.splits:
            return self._whole(text)
        return b"".join(map(self.memo.__getitem__, text.replace("\n", " ").split(" ")))


def _byte_letters() -> list[str]:
    """The letter that stands for each byte in byte-level vocabularies: visible Latin-1 ones themselves, others from 256 on."""
    out, spare = [], 256
    for b in range(256):
        if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b <= 255:
            out.append(chr(b))
        else:
            out.append(chr(spare))
            spare += 1
    return out


_encoders: dict[str, WordEncoder] = {}


def encoder(path: str) -> WordEncoder:
    if path not in _encoders:
        _encoders[path] = WordEncoder(path)
    return _encoders[path]


def scaled_frequencies(counts: np.ndarray, scale: int = SCALE) -> np.ndarray:
    """Slots of each id, summing to 2^scale: at least one for each id that occurs, none for others."""
    there = np.flatnonzero(counts)
    total = 1 << scale
    if len(there) > total:
        raise ValueError("more ids than slots")
    slots = np.zeros(len(counts), np.int64)
    if len(there):
        spare = total - len(there)
        slots[there] = 1 + (counts[there] * (spare / counts.sum())).astype(np.int64)
        slots[there[np.argmax(slots[there])]] += total - slots.sum()
    return slots


class Coder:
    """Encodes and decodes blocks of ids with one frequency table."""

    def __init__(self, slots: np.ndarray, scale: int = SCALE):
        self.scale = _U(scale)
        self.freq = slots.astype(_U)
        self.start = np.concatenate([[0], np.cumsum(slots)[:-1]]).astype(_U)
        self.of_slot = np.repeat(np.arange(len(slots), dtype=np.uint32), slots)

    def encode(self, ids: np.ndarray) -> tuple[int, int, list[tuple[int, np.ndarray]], np.ndarray]:
        """lanes, steps, checkpoints (word offset, states), words."""
        lanes = int(min(LANES, max(1, len(ids) // 64)))
        steps = -(-len(ids) // lanes)
        x = np.full(lanes, _LOW, _U)
        chunks: list[np.ndarray] = []
        states: dict[int, np.ndarray] = {}
        for t in range(steps - 1, -1, -1):
            s = ids[t * lanes : (t + 1) * lanes]
            m = len(s)
            f, c, y = self.freq[s], self.start[s], x[:m]
            over = y >= (((_LOW >> self.scale) << _U(32)) * f)
            chunks.append((y[over] & _U(0xFFFFFFFF)).astype(np.uint32))
            y = np.where(over, y >> _U(32), y)
            x[:m] = ((y // f) << self.scale) + (y % f) + c
            if t % CHECKPOINT_STEPS == 0:
                states[t] = x.copy()
        chunks.reverse()
        before = np.concatenate([[0], np.cumsum([len(c) for c in chunks])]) if chunks else np.zeros(1, np.int64)
        return lanes, steps, [(int(before[t]), states[t]) for t in sorted(states)], np.concatenate(chunks) if chunks else np.zeros(0, np.uint32)

    def decode(self, lanes: int, tokens: int, words: np.ndarray, at: int, states: np.ndarray, first: int, last: int) -> np.ndarray:
        """Ids of steps first to last, from the checkpoint taken before step first."""
        x, mask, out = states.copy(), (_U(1) << self.scale) - _U(1), []
        for t in range(first, last):
            m = min(lanes, tokens - t * lanes)
            y = x[:m]
            slot = y & mask
            s = self.of_slot[slot]
            y = self.freq[s] * (y >> self.scale) + slot - self.start[s]
            need = np.flatnonzero(y < _LOW)
            y[need] = (y[need] << _U(32)) | words[at : at + len(need)].astype(_U)
            at += len(need)
            x[:m] = y
            out.append(s)
        return np.concatenate(out) if out else np.zeros(0, np.uint32)


def pack_block(coder: Coder, doc_ids: list[int | None], lengths: list[int], ids: np.ndarray) -> bytes:
    lanes, steps, points, words = coder.encode(ids)
    head = b"RAN1" + struct.pack("<5I", lanes, steps, len(ids), len(doc_ids), CHECKPOINT_STEPS)
    docs = np.array([x or 0 for x in doc_ids], "<i8").tobytes() + bytes(x is None for x in doc_ids) + np.array(lengths, "<u4").tobytes()
    return head + docs + b"".join(struct.pack("<I", at) + s.astype("<u8").tobytes() for at, s in points) + words.astype("<u4").tobytes()


def unpack_block(coder: Coder, data: bytes, crc: int) -> tuple[list[int | None], np.ndarray, np.ndarray]:
    """Document ids, their lengths and all ids of a block; every span between checkpoints decodes on its own."""
    if zlib.crc32(data) != crc or data[:4] != b"RAN1":
        raise ValueError("damaged block: its checksum does not agree")
    lanes, steps, tokens, docs, every = struct.unpack_from("<5I", data, 4)
    at = 24
    doc_ids = np.frombuffer(data, "<i8", docs, at)
    flags = np.frombuffer(data, np.uint8, docs, at + 8 * docs)
    lengths = np.frombuffer(data, "<u4", docs, at + 9 * docs)
    at += 13 * docs
    points = []
    for _ in range(0, steps, every):
        points.append((struct.unpack_from("<I", data, at)[0], np.frombuffer(data, "<u8", lanes, at + 4).astype(_U)))
        at += 4 + 8 * lanes
    words = np.frombuffer(data, "<u4", (len(data) - at) // 4, at)
    spans = [coder.decode(lanes, tokens, words, w, s, k * every, min(steps, (k + 1) * every)) for k, (w, s) in enumerate(points)]
    return [None if f else int(x) for x, f in zip(doc_ids, flags, strict=True)], lengths, np.concatenate(spans) if spans else np.zeros(0, np.uint32)


FILE_SCHEMA = "part int, segment long, table binary, blocks array<struct<start: long, n_tokens: long, crc: long, data: binary>>"


def _write_segments(path: str, end_id: int, lean: bool = False):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        enc, part = encoder(path), TaskContext.get().partitionId()
        enc.most = _LEAN if lean else (_MEMO_MAX, _PIECES_MAX)
        size = max(enc.size, end_id + 1)
        end = np.array([end_id], "<u4").tobytes()
        docs: list[tuple[int | None, int]] = []
        held: list[bytes] = []
        n, segment, before = 0, 0, 0

        def flush() -> pa.RecordBatch:
            ids = np.frombuffer(b"".join(held), "<u4")
            slots = scaled_frequencies(np.bincount(ids, minlength=size))
            coder, blocks, at, first, tokens = Coder(slots), [], 0, 0, 0
            for k, (_, m) in enumerate(docs):
                tokens += m
                if tokens >= BLOCK_TOKENS or k == len(docs) - 1:
                    some = docs[first : k + 1]
                    data = pack_block(coder, [d for d, _ in some], [c for _, c in some], ids[at : at + tokens])
                    blocks.append({"start": before + at, "n_tokens": tokens, "crc": zlib.crc32(data), "data": data})
                    at, first, tokens = at + tokens, k + 1, 0
            block = pa.struct([("start", pa.int64()), ("n_tokens", pa.int64()), ("crc", pa.int64()), ("data", pa.binary())])
            return bs.to_batches(
                pa.schema([("part", pa.int32()), ("segment", pa.int64()), ("table", pa.binary()), ("blocks", pa.list_(block))]), {"part": [part], "segment": [segment], "table": [zlib.compress(slots.astype("<u4").tobytes())], "blocks": [blocks]}
            )

        for batch in batches:
            for doc, text in zip(batch.column("id").to_pylist(), batch.column("text"), strict=True):
                ids = enc.ids(text.as_py() or "") + end
                docs.append((doc, len(ids) // 4))
                held.append(ids)
                n += len(ids) // 4
                if n >= SEGMENT_TOKENS:
                    yield flush()
                    before, segment = before + n, segment + 1
                    docs, held, n = [], [], 0
        if n:
            yield flush()
        docs, held = [], []
        bs.give_back(caches=lean)

    return run


def _read_blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    key, coder = None, None
    for batch in batches:
        for part, segment, table_, start, crc, data in zip(*(batch.column(c) for c in ("part", "segment", "table", "start", "crc", "data")), strict=True):
            if key != (part.as_py(), segment.as_py()):
                key, coder = (part.as_py(), segment.as_py()), Coder(np.frombuffer(zlib.decompress(table_.as_py()), "<u4").astype(np.int64))
            doc_ids, lengths, ids = unpack_block(coder, data.as_py(), crc.as_py())
            ends = np.cumsum(lengths.astype(np.int64))
            raw = memoryview(ids.astype("<u4").tobytes())
            yield bs.to_batches(
                pa.schema([("id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64())]),
                {"id": doc_ids, "start": start.as_py() + ends - lengths, "n_tokens": lengths.astype(np.int64), "ids_crc32": [zlib.crc32(raw[4 * (e - k) : 4 * e]) for e, k in zip(ends.tolist(), lengths.tolist(), strict=True)]},
            )


def write_token_files(docs: DataFrame, tokenizer: str, id_col: str = "doc_id", text_col: str = "text", end_id: int = 2, lean: bool = False) -> str:
    """Write the token files and return their path in the shared folder. Every text is tokenized once."""
    base = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    placed = base.select("id", "text", F.substring("text", 1, PLACE).alias("begin"), F.xxhash64("text").alias("h"), F.spark_partition_id().alias("of"))
    # rows alike but for where they come from are equal, so their order among each other changes no result
    ordered = placed.repartitionByRange(parts, "id", "begin", "h", "of").sortWithinPartitions("id", "begin", "h", "text").select("id", "text")
    return write_table(ordered.mapInArrow(_write_segments(tokenizer, end_id, lean), FILE_SCHEMA), "token_files")


def read_token_files(spark, path: str) -> DataFrame:
    """(id, start, n_tokens, ids_crc32) of each document, decoded from the files."""
    stored = spark.read.schema(FILE_SCHEMA).parquet(path)
    parts = stored.select("part", F.aggregate("blocks", F.lit(0).cast("long"), lambda a, b: a + b["n_tokens"]).alias("n")).groupBy("part").agg(F.sum("n").alias("n")).collect()  # one row per written file
    starts, total = [], 0
    for r in sorted(parts, key=lambda r: r.part):
        starts.append((r.part, total))
        total += r.n
    at = F.broadcast(spark.createDataFrame(starts, "part int, base long"))
    blocks = stored.join(at, "part").select("part", "segment", "table", "base", F.explode("blocks").alias("b")).select("part", "segment", "table", (F.col("base") + F.col("b.start")).alias("start"), "b.crc", "b.data")
    return blocks.mapInArrow(_read_blocks, "id long, start long, n_tokens long, ids_crc32 long")


def op9_token_store(spark, sf_dir: str, docs: DataFrame | None = None) -> DataFrame:
    from semcloak import _tokenizer_assets

    lean = docs is not None  # a stage among others
    docs = table(spark, sf_dir, "documents") if docs is None else docs
    return read_token_files(spark, write_token_files(docs, str(_tokenizer_assets.path("word_bpe_49k.json")), lean=lean)).withColumnRenamed("id", "doc_id")
