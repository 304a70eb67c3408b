"""Token ids in word-aligned blocks: Simple-8b coding, written as files in document order and read back.

A 64-bit word holds a 4-bit selector and as many ids of one bit width as fit in the other 60 bits. Each list of ids is
cut into blocks of BLOCK ids; a block's words follow one another and the offsets of all blocks are stored, so that
packing and unpacking step through all blocks of a batch at once. An id that needs over 60 bits is stored as 0 in its
word and listed, with its place, as an escape.

File format: a folder of Parquet files (any Hadoop file system, with Spark's commit protocol, so a lost executor's task
is simply run again). A row is a document: part (the range of doc_ids it lies in), doc_id, within (ids before it in its
part), n_tokens, and payload: little-endian uint32 counts of ids, blocks, words and escapes; uint32 word offset of each block;
uint64 words; escapes as (uint32 place, uint64 value). Parts follow each other in doc_id order and so do rows in a part.

Defined cases: a null text counts as empty, so its ids are the end id alone. A null doc_id comes first, rows with the same
doc_id follow each other by payload. An empty table makes an empty folder. Other columns are ignored, whatever their
names; very long texts are encoded whole, a slice of texts at a time.
"""

from __future__ import annotations

import os
import re
import zlib
from array import array
from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import doc_text, lean, partitions, shared_path, table, text_slices

BLOCK = 128
END_ID = 1
#: Fixed values of the code: how many ids of how many bits each selector stands for.
COUNTS = (240, 120, 60, 30, 20, 15, 12, 10, 8, 7, 6, 5, 4, 3, 2, 1)
WIDTHS = (0, 0, 1, 2, 3, 4, 5, 6, 7, 8, 10, 12, 15, 20, 30, 60)
_COUNT, _WIDTH = np.array(COUNTS), np.array(WIDTHS)


def _bits(values: np.ndarray) -> np.ndarray:
    if not len(values) or values.max() < np.uint64(1 << 53):
        return np.frexp(values.astype(np.float64))[1].astype(np.int8)
    high = (values >> np.uint64(30)).astype(np.float64)
    low = np.frexp((values & np.uint64((1 << 30) - 1)).astype(np.float64))[1]
    return np.where(high > 0, np.frexp(high)[1] + 30, low).astype(np.int8)


def _selectors(bits: np.ndarray) -> np.ndarray:
    """bits: a row for each block, 0 past its end. The densest selector whose width holds all ids that it would take."""
    def joined(a: np.ndarray, b: np.ndarray, k: int) -> np.ndarray:
        """Most bits in the window of a, and in that of b which begins k later."""
        out = a.copy()
        if k < a.shape[1]:
            np.maximum(out[:, :-k], b[:, k:], out=out[:, :-k])
        return out

    most = {1: bits}
    for count in (2, 3, 4, 5, 6, 7, 8):
        most[count] = joined(most[count - 1], bits, count - 1)
    for count, first, then in ((10, 8, 2), (12, 8, 4), (15, 8, 7), (20, 10, 10), (30, 15, 15), (60, 30, 30), (120, 60, 60), (240, 120, 120)):
        most[count] = joined(most[first], most[then], first)
    select = np.full(bits.shape, len(COUNTS) - 1, np.int8)
    for s in range(len(COUNTS) - 2, -1, -1):
        select[most[COUNTS[s]] <= WIDTHS[s]] = s
    return select


def pack(values: np.ndarray, begins: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Words of the blocks values[begins:ends], one block after the other, and the number of words of each.

    values: uint64, below 2**60; the blocks follow each other. Each step writes one word of every block that has ids
    left; a block's last word may hold fewer ids than its selector allows.
    """
    sizes = ends - begins
    grid = np.zeros((len(begins), BLOCK), np.int8)
    grid[np.arange(BLOCK) < sizes[:, None]] = _bits(values)
    select = _selectors(grid)[np.arange(BLOCK) < sizes[:, None]]
    # Where words begin: each step moves on by one word in every block that has ids left.
    taken = np.minimum(_COUNT[select], np.repeat(ends, sizes) - np.arange(len(values)))
    opens = np.zeros(len(values), bool)
    at, stop = begins[sizes > 0], ends[sizes > 0]
    while len(at):
        opens[at] = True
        at = at + taken[at]
        live = at < stop
        at, stop = at[live], stop[live]
    starts = np.flatnonzero(opens)
    if not len(starts):
        return np.zeros(0, np.uint64), np.zeros(len(begins), np.int64)
    lengths = np.diff(np.append(starts, len(values)))
    chosen = select[starts].astype(np.int64)
    shift = (np.arange(len(values)) - np.repeat(starts, lengths)) * np.repeat(_WIDTH[chosen], lengths)
    words = np.bitwise_or.reduceat(values << np.minimum(shift, 63).astype(np.uint64), starts)
    words[_WIDTH[chosen] == 0] = 0
    per_block = np.diff(np.searchsorted(starts, np.append(begins, len(values))))
    return words | chosen.astype(np.uint64) << np.uint64(60), per_block


def unpack(words: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Ids of all blocks in a row. starts: first word of each block; sizes: its number of ids."""
    select = (words >> np.uint64(60)).astype(np.int64)
    block = np.repeat(np.arange(len(starts)), np.diff(np.r_[starts, len(words)]))
    count = _COUNT[select]
    before = np.cumsum(count) - count
    place = before - before[starts][block] if len(words) else before
    count = np.minimum(count, sizes[block] - place)
    out = np.zeros(int(sizes.sum()), np.uint64)
    first = np.cumsum(count) - count
    for s, width in enumerate(WIDTHS):
        own = np.flatnonzero(select == s)
        if width and len(own):
            mask = np.uint64((1 << width) - 1)
            for j in range(COUNTS[s]):
                has = own[count[own] > j]
                if not len(has):
                    break
                out[first[has] + j] = (words[has] >> np.uint64(width * j)) & mask
    return out


def encode_lists(lists: Sequence[np.ndarray]) -> list[bytes]:
    """The payload of each list of ids."""
    sizes = np.array([len(x) for x in lists], np.int64)
    values = np.concatenate([np.asarray(x, np.uint64) for x in lists]) if len(lists) else np.zeros(0, np.uint64)
    ends = np.cumsum(sizes)
    big = np.flatnonzero(values >= np.uint64(1 << 60))
    plain = values
    if len(big):
        plain = values.copy()
        plain[big] = 0
    blocks = -(-sizes // BLOCK)
    owner = np.repeat(np.arange(len(lists)), blocks)
    nth = np.arange(len(owner)) - np.repeat(np.cumsum(blocks) - blocks, blocks)
    begins = (ends - sizes)[owner] + nth * BLOCK
    stops = np.minimum(begins + BLOCK, ends[owner])
    words, per_block = pack(plain, begins, stops)
    word_ends = np.cumsum(per_block)
    out, b, w, e = [], 0, 0, 0
    for i in range(len(lists)):
        b2 = b + int(blocks[i])
        w2 = int(word_ends[b2 - 1]) if b2 > b else w
        e2 = int(np.searchsorted(big, ends[i]))
        own = big[e:e2]
        offsets = (word_ends[b:b2] - per_block[b:b2] - w).astype("<u4")
        head = np.array([sizes[i], b2 - b, w2 - w, e2 - e], "<u4")
        out.append(head.tobytes() + offsets.tobytes() + words[w:w2].astype("<u8").tobytes() + (own - (ends[i] - sizes[i])).astype("<u4").tobytes() + values[own].astype("<u8").tobytes())
        b, w, e = b2, w2, e2
    return out


def decode_payloads(payloads: Sequence[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Ids of all payloads in a row, and the offsets of each one's."""
    words, starts, sizes, counts, escapes = [], [], [], [], []
    base = total = 0
    for p in payloads:
        n, blocks, n_words, n_escapes = np.frombuffer(p, "<u4", 4).tolist()
        at = 16 + 4 * blocks
        starts.append(np.frombuffer(p, "<u4", blocks, 16).astype(np.int64) + base)
        words.append(np.frombuffer(p, "<u8", n_words, at))
        sizes.append(np.minimum(BLOCK, n - BLOCK * np.arange(blocks)))
        if n_escapes:
            at += 8 * n_words
            escapes.append((np.frombuffer(p, "<u4", n_escapes, at).astype(np.int64) + total, np.frombuffer(p, "<u8", n_escapes, at + 4 * n_escapes)))
        counts.append(n)
        base += n_words
        total += n
    if not payloads:
        return np.zeros(0, np.uint64), np.zeros(1, np.int64)
    ids = unpack(np.concatenate(words).astype(np.uint64), np.concatenate(starts), np.concatenate(sizes).astype(np.int64))
    for place, value in escapes:
        ids[place] = value
    return ids, np.r_[0, np.cumsum(counts)]


def default_tokenizer() -> str:
    from peerjoin import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


#: Latin-1 letters: each has one lower-case letter and no other normal form, so a run of them is one pre-token.
_LATIN = re.compile("[A-Za-zÀ-ÖØ-öø-ÿ]+")
#: Punctuation that closes a word; the pre-tokenizer sets it off from letters.
_CLOSING = re.compile(r"(?<=[A-Za-zÀ-ÖØ-öø-ÿ])([.,;:!?|*$%&#]+)(?=[ \n]|\Z)")
#: Bytes of words and ids that a worker keeps, about ENTRY a word besides.
KEPT_BYTES, ENTRY = 64 << 20, 170


def _byte_characters() -> dict[int, str]:
    """The character that stands for each byte in byte-level vocabularies: itself where it prints, else from U+0100 on."""
    printed = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(printed)]
    return {b: chr(b) for b in printed} | {b: chr(256 + i) for i, b in enumerate(rest)}


class WordTokenizer(dict):
    """Ids by the tokenizers library for texts whose white space separates words in its pre-tokenizer; a dict of word -> ids.

    A text is cut at spaces and line feeds, and before punctuation that closes a run of letters; each distinct word is
    encoded when it is first looked up (word by word the library gives what it gives for the whole, as its pre-tokenizer
    drops white space, sets punctuation off from letters, and its normaliser doesn't reach across either). A run of Latin-1
    letters goes to the library's model itself in lower case, all else through the whole tokenizer. Words found are
    kept up to KEPT_BYTES.
    """

    def __init__(self, path: str):
        super().__init__()
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.model = self.tokenizer.model
        self.characters = _byte_characters()
        self.kind = "H" if self.tokenizer.get_vocab_size() <= 1 << 16 else "I"
        self.bytes = 0

    def __missing__(self, word: str) -> bytes:
        if not word:
            ids = []
        elif word.isascii() and word.isalpha():
            ids = [t.id for t in self.model.tokenize(word.lower())]
        elif _LATIN.fullmatch(word):
            ids = [t.id for t in self.model.tokenize(word.lower().encode().decode("latin-1").translate(self.characters))]
        else:
            ids = self.tokenizer.encode(word, add_special_tokens=False).ids
        found = array(self.kind, ids).tobytes()
        self.bytes += ENTRY + len(word) + len(found)
        self[word] = found
        return found

    def encode(self, texts: Sequence[str], end_id: int | None = None) -> list[np.ndarray]:
        if self.bytes > KEPT_BYTES:
            self.clear()
            self.bytes = 0
        end = array(self.kind, [] if end_id is None else [end_id]).tobytes()
        kind = np.uint16 if self.kind == "H" else np.uint32
        ids = self.__getitem__
        return [np.frombuffer(b"".join(map(ids, _CLOSING.sub(r" \1", t).replace("\n", " ").split(" "))) + end, kind) for t in texts]


_tokenizers: dict[str, WordTokenizer] = {}


def tokenizer(path: str) -> WordTokenizer:
    if path not in _tokenizers:
        _tokenizers[path] = WordTokenizer(path)
    return _tokenizers[path]


def write_token_files(docs: DataFrame, folder: str, path: str | None = None, end_id: int = END_ID, parts: int | None = None) -> None:
    """Encodes each whole text, appends end_id and writes the ids in ascending doc_id order into folder."""
    path = path or default_tokenizer()
    parts = parts or partitions(docs.sparkSession)
    shares = [i / parts for i in range(1, parts)] or [1.0]
    edges = np.unique(np.array(docs.agg(F.percentile_approx("doc_id", shares, max(10000, 20 * parts))).first()[0] or [], np.int64))

    def encode(batches):
        t = tokenizer(path)
        for b in text_slices(batches):
            lists = t.encode(b.column("text").to_pylist(), end_id)
            ids = b.column("doc_id").fill_null(np.iinfo(np.int64).min).to_numpy(zero_copy_only=False)
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.searchsorted(edges, ids), pa.int32()), b.column("doc_id"), pa.array([len(x) for x in lists], pa.int64()), pa.array(encode_lists(lists), pa.binary())],
                ["part", "doc_id", "n_tokens", "payload"],
            )

    def number(batches):
        seen = 0
        for b in batches:
            if b.num_rows:
                n = b.column("n_tokens").to_numpy()
                yield pa.RecordBatch.from_arrays([b.column("part"), b.column("doc_id"), pa.array(seen + np.cumsum(n) - n), b.column("n_tokens"), b.column("payload")], ["part", "doc_id", "within", "n_tokens", "payload"])
                seen += int(n.sum())

    coded = doc_text(docs).mapInArrow(lean(encode), "part int, doc_id long, n_tokens long, payload binary")
    dealt = coded.repartitionById(len(edges) + 1, F.col("part")).sortWithinPartitions("doc_id", "payload")
    dealt.mapInArrow(lean(number), "part int, doc_id long, within long, n_tokens long, payload binary").write.option("compression", "none").parquet(folder)


def read_token_files(spark: SparkSession, folder: str) -> DataFrame:
    """part, doc_id, start, n_tokens, payload, from the files alone. start: ids of all documents before it."""
    rows = spark.read.schema("part int, doc_id long, within long, n_tokens long, payload binary").parquet(folder)
    totals = {r["part"]: r["n"] for r in rows.groupBy("part").agg(F.sum("n_tokens").alias("n")).collect()}  # a row for each part
    keys = sorted(totals)
    before = np.cumsum([0, *[totals[k] for k in keys]])
    starts = spark.createDataFrame(pa.table({"part": pa.array(keys, pa.int32()), "before": pa.array(before[: len(keys)], pa.int64())}))
    return rows.join(F.broadcast(starts), "part").select("part", "doc_id", (F.col("before") + F.col("within")).alias("start"), "n_tokens", "payload")


def token_lists(stored: DataFrame) -> DataFrame:
    """doc_id, start, ids."""

    def run(batches):
        for b in batches:
            ids, ends = decode_payloads(b.column("payload").to_pylist())
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("start"), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(ids.astype(np.int64)))], ["doc_id", "start", "ids"])

    return stored.select("doc_id", "start", "payload").mapInArrow(lean(run), "doc_id long, start long, ids array<long>")


def token_checksums(stored: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 (of the decoded ids as little-endian unsigned 32-bit integers)."""

    def run(batches):
        for b in batches:
            for at in range(0, b.num_rows, 500):
                part = b.slice(at, 500)
                ids, ends = decode_payloads(part.column("payload").to_pylist())
                raw = ids.astype("<u4").tobytes()
                sums = [zlib.crc32(raw[4 * i : 4 * j]) for i, j in zip(ends[:-1].tolist(), ends[1:].tolist())]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("start"), pa.array(np.diff(ends)), pa.array(sums, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])

    return stored.select("doc_id", "start", "payload").mapInArrow(lean(run), "doc_id long, start long, n_tokens long, ids_crc32 long")


def op2_token_files(spark, sf_dir: str) -> DataFrame:
    folder = shared_path(spark, "tokens")
    write_token_files(table(spark, sf_dir, "documents"), folder)
    return token_checksums(read_token_files(spark, folder))
