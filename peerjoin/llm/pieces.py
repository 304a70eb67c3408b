"""Byte-pair encoding and decoding by a SentencePiece model file, in vectorised merge rounds.

The model file is read with a small protobuf reader; each piece and each way to split it into two known symbols becomes
an entry (left, right) -> (rank, merged) of a hash table in numpy arrays. A batch's distinct words are laid out as one
flat array of symbols. A round looks up all neighbouring pairs, takes the least rank of each word by a segmented
minimum, merges its occurrences from the left at once, and compacts the array; words without a pair leave it. Rounds end
when none is left. Symbols without a piece fall back to byte pieces.

Merging several occurrences at once equals merging them one by one only while no new pair ranks at or before the
round's: then a word's later merges wait for the next round (checked by looking up the pairs that a merge makes).

No piece spans from a letter into a following space mark, so a text is cut before each run of space marks into words that
are encoded on their own; each distinct word is encoded once a task and kept in a table bounded by its bytes.

Defined cases: a null text counts as empty and has no ids. Empty tables give no rows; other columns are ignored,
whatever their names; repeated rows give repeated results. Very long words and texts are taken whole; a word of many
thousand characters without a space takes a round for each rank that it holds.
"""

from __future__ import annotations

import codecs
import hashlib
import re
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import doc_text, lean, table, text_slices

MARK = "▁"
#: Fixed values of the model format: piece types.
NORMAL, UNKNOWN, CONTROL, USER, UNUSED, BYTE = 1, 2, 3, 4, 5, 6
NO_RANK = np.iinfo(np.int32).max

codecs.register_error("each_byte", lambda e: ("�", e.start + 1))


def default_model() -> str:
    from peerjoin import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def _fields(data: bytes) -> Iterator[tuple[int, object]]:
    """Field number and value of each entry of a protobuf message."""
    at = 0

    def varint() -> int:
        nonlocal at
        value = shift = 0
        while True:
            b = data[at]
            at += 1
            value |= (b & 127) << shift
            shift += 7
            if b < 128:
                return value

    while at < len(data):
        tag = varint()
        kind = tag & 7
        if kind == 0:
            yield tag >> 3, varint()
        else:
            size = varint() if kind == 2 else {1: 8, 5: 4}[kind]
            yield tag >> 3, data[at : at + size]
            at += size


def read_model(path: str) -> tuple[list[tuple[str, float, int]], dict[str, bool]]:
    """Pieces as (text, score, type), and the normaliser's switches."""
    pieces: list[tuple[str, float, int]] = []
    switches = {"add_dummy_prefix": True, "remove_extra_whitespaces": True, "escape_whitespaces": True, "charsmap": False}
    with open(path, "rb") as f:
        for field, value in _fields(f.read()):
            if field == 1:
                entry = dict(_fields(value))
                pieces.append((entry.get(1, b"").decode(), float(np.frombuffer(entry.get(2, bytes(4)), np.float32)[0]), entry.get(3, NORMAL)))
            elif field == 3:
                for key, v in _fields(value):
                    name = {2: "charsmap", 3: "add_dummy_prefix", 4: "remove_extra_whitespaces", 5: "escape_whitespaces"}.get(key)
                    if name:
                        switches[name] = bool(v)
    return pieces, switches


class PairTable:
    """(left, right) -> row of rank and merged symbol; a multiplicative hash with an overflow list."""

    BITS = 21

    def __init__(self, keys: np.ndarray, ranks: np.ndarray, merged: np.ndarray):
        self.keys, self.ranks, self.merged = np.append(keys, np.int64(-1)), np.append(ranks, np.int32(NO_RANK)), np.append(merged, np.int32(-1))
        slots = self._slot(keys)
        self.rows = np.full(1 << self.BITS, len(keys), np.int32)
        self.rows[slots[::-1]] = np.arange(len(keys) - 1, -1, -1, dtype=np.int32)
        over = np.flatnonzero(self.rows[slots] != np.arange(len(keys)))
        self.crowded = np.zeros(1 << self.BITS, bool)
        self.crowded[slots[over]] = True
        order = np.argsort(keys[over])
        self.over_keys, self.over_rows = keys[over][order], over[order].astype(np.int32)

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.BITS)).astype(np.int64)

    def find(self, keys: np.ndarray) -> np.ndarray:
        slots = self._slot(keys)
        rows = self.rows[slots]
        miss = self.keys[rows] != keys
        rows[miss] = len(self.keys) - 1
        again = np.flatnonzero(miss & self.crowded[slots])
        if len(again) and len(self.over_keys):
            at = np.minimum(np.searchsorted(self.over_keys, keys[again]), len(self.over_keys) - 1)
            hit = self.over_keys[at] == keys[again]
            rows[again[hit]] = self.over_rows[at[hit]]
        return rows


class PieceModel:
    def __init__(self, path: str):
        self.pieces, switches = read_model(path)
        if switches["charsmap"] or switches["remove_extra_whitespaces"] or not (switches["add_dummy_prefix"] and switches["escape_whitespaces"]):
            raise ValueError("only models with identity normalisation, escaped spaces and a leading space are handled")
        symbols = {p: i for i, (p, _, kind) in enumerate(self.pieces) if kind in (NORMAL, USER, UNUSED)}
        if any(kind in (USER, UNUSED) for _, _, kind in self.pieces):
            raise ValueError("models with user-defined or unused pieces are not handled")
        if any(MARK in p.lstrip(MARK) for p in symbols):
            raise ValueError("a piece has a space mark after a letter: texts can't be cut at spaces")
        self.n_pieces = len(self.pieces)
        self.unknown = next(i for i, x in enumerate(self.pieces) if x[2] == UNKNOWN)
        self.byte_ids = np.full(256, self.unknown, np.int32)
        for i, (p, _, kind) in enumerate(self.pieces):
            if kind == BYTE:
                self.byte_ids[int(p[3:-1], 16)] = i
        for p in list(symbols):
            for c in p:
                symbols.setdefault(c, len(symbols) + self.n_pieces)
        self.n_symbols = max(symbols.values()) + 2
        scores = sorted({-s for p, s, kind in self.pieces if kind == NORMAL})
        rank_of = {s: i for i, s in enumerate(scores)}
        keys, ranks, merged = [], [], []
        for i, (p, s, kind) in enumerate(self.pieces):
            if kind == NORMAL:
                for cut in range(1, len(p)):
                    left, right = symbols.get(p[:cut]), symbols.get(p[cut:])
                    if left is not None and right is not None:
                        keys.append(left * self.n_symbols + right)
                        ranks.append(rank_of[-s])
                        merged.append(i)
        self.pairs = PairTable(np.array(keys, np.int64), np.array(ranks, np.int32), np.array(merged, np.int32))
        self.char_symbols = np.full(0x110000, -1, np.int32)
        for p, i in symbols.items():
            if len(p) == 1:
                self.char_symbols[ord(p)] = i
        surface = lambda p, kind: {UNKNOWN: " ⁇ ".encode(), CONTROL: b""}.get(kind, p.replace(MARK, " ").encode())
        self.surface = [bytes([int(p[3:-1], 16)]) if kind == BYTE else surface(p, kind) for p, _, kind in self.pieces]
        self.opens_with_mark = [p.startswith(MARK) for p, _, _ in self.pieces]
        self.silent = [kind == CONTROL for _, _, kind in self.pieces]

    def _rank_rows(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        keys = left.astype(np.int64) * self.n_symbols + right
        keys[(left < 0) | (right < 0)] = -2
        return self.pairs.find(keys)

    def merge_words(self, words: Sequence[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all words in a row, and the offsets of each word's ids. Words use the space mark for spaces."""
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        points = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), np.uint32)
        # An unknown symbol is held as -2 - its code point.
        symbols = self.char_symbols[points].astype(np.int64)
        symbols = np.where(symbols < 0, -2 - points.astype(np.int64), symbols)
        word = np.repeat(np.arange(len(words)), sizes)
        done_symbols, done_words = [], []
        while len(symbols):
            left, right = symbols[:-1], symbols[1:]
            rows = self._rank_rows(left, right)
            rows[word[:-1] != word[1:]] = len(self.pairs.keys) - 1
            rows = np.append(rows, np.int32(len(self.pairs.keys) - 1))
            ranks = self.pairs.ranks[rows]
            begins = np.flatnonzero(np.r_[True, word[1:] != word[:-1]])
            least = np.minimum.reduceat(ranks, begins)
            sizes = np.diff(np.r_[begins, len(word)])
            live = np.repeat(least < NO_RANK, sizes)
            if not live.all():
                done_symbols.append(symbols[~live])
                done_words.append(word[~live])
                symbols, word, rows, ranks = symbols[live], word[live], rows[live], ranks[live]
                least = np.repeat(least, sizes)[live]
            else:
                least = np.repeat(least, sizes)
            if not len(symbols):
                break
            chosen = self._leftmost(np.flatnonzero(ranks == least), word)
            made = self.pairs.merged[rows[chosen]].astype(np.int64)
            chosen, made = self._safe(symbols, word, least, chosen, made)
            symbols = symbols.copy()
            symbols[chosen] = made
            keep = np.ones(len(symbols), bool)
            keep[chosen + 1] = False
            symbols, word = symbols[keep], word[keep]
        if not done_symbols:
            return np.zeros(0, np.int32), np.zeros(len(words) + 1, np.int64)
        symbols, word = np.concatenate(done_symbols), np.concatenate(done_words)
        order = np.argsort(word, kind="stable")
        return self._to_ids(symbols[order], word[order], len(words))

    @staticmethod
    def _leftmost(found: np.ndarray, word: np.ndarray) -> np.ndarray:
        """Of overlapping pairs (neighbouring positions) every second one, from the left."""
        if len(found) < 2:
            return found
        fresh = np.r_[True, (found[1:] != found[:-1] + 1) | (word[found[1:]] != word[found[:-1]])]
        runs = np.flatnonzero(fresh)
        place = np.arange(len(found)) - np.repeat(runs, np.diff(np.r_[runs, len(found)]))
        return found[place % 2 == 0]

    def _safe(self, symbols: np.ndarray, word: np.ndarray, least: np.ndarray, chosen: np.ndarray, made: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Drops a word's merges after the first one that makes a pair ranked at or before this round's."""
        of = word[chosen]
        several = np.zeros(len(chosen), bool)
        if len(chosen) > 1:
            same = of[1:] == of[:-1]
            several[1:] |= same
            several[:-1] |= same
        at = np.flatnonzero(several)
        if not len(at):
            return chosen, made
        place, got = chosen[at], made[at]
        before = np.where(place > 0, symbols[place - 1], -1)
        before[(place == 0) | (word[place - 1] != word[place])] = -1
        touching = np.r_[False, (place[1:] == place[:-1] + 2) & (of[at][1:] == of[at][:-1])]
        before[touching] = got[np.flatnonzero(touching) - 1]
        beyond = np.minimum(place + 2, len(symbols) - 1)
        after = np.where((place + 2 < len(symbols)) & (word[beyond] == word[place]), symbols[beyond], -1)
        limit = least[place]
        ranks = np.minimum(self.pairs.ranks[self._rank_rows(before, got)], self.pairs.ranks[self._rank_rows(got, after)])
        bad = ranks <= limit
        if not bad.any():
            return chosen, made
        groups = of[at]
        begins = np.flatnonzero(np.r_[True, groups[1:] != groups[:-1]])
        count = np.cumsum(bad) - bad
        since = count - np.repeat(count[begins], np.diff(np.r_[begins, len(groups)]))
        drop = np.zeros(len(chosen), bool)
        drop[at[since > 0]] = True
        return chosen[~drop], made[~drop]

    def _to_ids(self, symbols: np.ndarray, word: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """Byte pieces for symbols that are not pieces."""
        odd = np.flatnonzero((symbols < 0) | (symbols >= self.n_pieces))
        if len(odd):
            back = {v: c for c, v in enumerate(self.char_symbols.tolist()) if v >= self.n_pieces} if (symbols >= self.n_pieces).any() else {}
            runs, at = [], 0
            for i in odd.tolist():
                s = int(symbols[i])
                data = chr(back[s] if s >= self.n_pieces else -2 - s).encode("utf-8", "surrogatepass")
                runs += [(symbols[at:i], word[at:i]), (self.byte_ids[list(data)], np.full(len(data), word[i]))]
                at = i + 1
            runs.append((symbols[at:], word[at:]))
            symbols, word = np.concatenate([r[0] for r in runs]), np.concatenate([r[1] for r in runs])
        return symbols.astype(np.int32), np.searchsorted(word, np.arange(n + 1))

    @staticmethod
    def words_of(text: str) -> list[str]:
        """The text's words without the space mark that each opens with."""
        if not text:
            return []
        if MARK in text:
            text = text.replace(MARK, " ")
        if text[0] == " " or "  " in text:
            return [w[1:] for w in re.findall(" +[^ ]*", " " + text)]
        return text.split(" ")

    def encode_words(self, words: Sequence[str]) -> list[np.ndarray]:
        ids, ends = self.merge_words([MARK + w.replace(" ", MARK) for w in words])
        return [ids[a:b] for a, b in zip(ends[:-1], ends[1:])]

    def encode(self, texts: Sequence[str]) -> list[np.ndarray]:
        split = [self.words_of(t) for t in texts]
        distinct = list(dict.fromkeys(w for ws in split for w in ws))
        found = dict(zip(distinct, self.encode_words(distinct)))
        return [np.concatenate([found[w] for w in ws]) if ws else np.zeros(0, np.int32) for ws in split]

    def decode(self, ids: Sequence[int]) -> str:
        """A run of byte pieces is read as UTF-8, each stray byte as U+FFFD; control pieces are silent and end a run."""
        runs: list[list[bytes]] = [[]]
        first = None
        for i in map(int, ids):
            if self.silent[i]:
                runs.append([])
            else:
                first = i if first is None else first
                runs[-1].append(self.surface[i])
        out = "".join([b"".join(run).decode("utf-8", "each_byte") for run in runs])
        return out[1:] if first is not None and self.opens_with_mark[first] else out


_models: dict[str, PieceModel] = {}


def model(path: str) -> PieceModel:
    if path not in _models:
        _models[path] = PieceModel(path)
    return _models[path]


def encode_documents(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, ids: the ids of each whole text."""
    path = path or default_model()

    def run(batches):
        m = model(path)
        for b in text_slices(batches):
            ids = m.encode(b.column("text").to_pylist())
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array([x.tolist() for x in ids], pa.list_(pa.int32()))], ["doc_id", "ids"])

    return doc_text(docs).mapInArrow(lean(run), "doc_id long, ids array<int>")


def decode_documents(encoded: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, text: the text that each list of ids stands for."""
    path = path or default_model()

    def run(batches):
        m = model(path)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array([m.decode(x) for x in b.column("ids").to_pylist()], pa.string())], ["doc_id", "text"])

    return encoded.select("doc_id", F.coalesce("ids", F.array().cast("array<int>")).alias("ids")).mapInArrow(lean(run), "doc_id long, text string")


#: Bytes of words, ids and decoded texts that a task keeps, their dictionaries' share (about ENTRY a word) counted.
KEPT_BYTES, ENTRY = 48 << 20, 400


class WordMemo:
    """For each distinct word: its ids as decimal text, and the text that they decode to. Starts anew beyond KEPT_BYTES."""

    def __init__(self, m: PieceModel):
        self.m, self.ids, self.texts, self.bytes = m, {}, {}, 0

    def learn(self, split: list[list[str]]) -> None:
        new = set().union(*split) - self.ids.keys()
        if self.ids and self.bytes + ENTRY * len(new) + 4 * sum(map(len, new)) > KEPT_BYTES:
            self.ids, self.texts, self.bytes = {}, {}, 0
            new = set().union(*split)
        self.bytes += ENTRY * len(new) + 4 * sum(map(len, new))
        words = list(new)
        ids, ends = self.m.merge_words([MARK + w.replace(" ", MARK) for w in words])
        flat, ends = ids.tolist(), ends.tolist()
        surface = self.m.surface
        for w, a, b in zip(words, ends[:-1], ends[1:]):
            own = flat[a:b]
            self.ids[w] = ",".join(map(str, own))
            self.texts[w] = b"".join([surface[i] for i in own])


def token_digests(docs: DataFrame, path: str | None = None) -> DataFrame:
    """Encodes and decodes each whole text: doc_id, n_tokens, ids_sha256 (decimal ids joined by commas), decoded_sha256."""
    path = path or default_model()

    def run(batches):
        memo = WordMemo(model(path))
        for b in text_slices(batches):
            split = [memo.m.words_of(t) for t in b.column("text").to_pylist()]
            memo.learn(split)
            counts, id_sums, text_sums = [], [], []
            for words in split:
                ids = ",".join([memo.ids[w] for w in words]).encode()
                # The first piece's leading space goes, as decode() has it.
                text = b"".join([memo.texts[w] for w in words])[1:].decode("utf-8", "each_byte")
                counts.append(ids.count(b",") + bool(ids))
                id_sums.append(hashlib.sha256(ids).hexdigest())
                text_sums.append(hashlib.sha256(text.encode()).hexdigest())
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(counts, pa.int64()), pa.array(id_sums), pa.array(text_sums)], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return doc_text(docs).mapInArrow(lean(run), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def op1_sentencepiece(spark, sf_dir: str) -> DataFrame:
    return token_digests(table(spark, sf_dir, "documents"))
