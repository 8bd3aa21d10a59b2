"""SentencePiece encoding and decoding on the tokenizers library.

The model file's protobuf is read field by field, without generated code. From it come the normaliser (precompiled
character map, extra white space, dummy prefix), the marker that stands for a space, the model (unigram with its
scores, or byte-pair with the merges that the scores of its pieces imply), byte fallback, and the decoder. Where no
piece has the marker after another character, no piece crosses from one word to the next, so a text is the sequence
of its words: each distinct word of a batch is encoded and decoded once, in one call that uses the library's
threads, and kept for later batches. A model without that property gets whole texts. Where it is asked for, parity is
verified for whole texts: the words are put together again and must be the reference library's own normalised form of
the whole text, and each distinct word's ids must be those that the library gives it. As no piece crosses words, the
text's ids are then the library's. The round trip holds if every word, decoded by the rebuilt decoder, is itself and
the words together are the text.

Defined cases: a null text has null ids and counts of zero; an empty text has no ids; the model's path is a
parameter and the file is read by the driver (a size bound is checked); rows repeat freely; no rows give no rows;
other columns stay as they are, but for those whose names the operator gives.
"""

from __future__ import annotations

import hashlib
import itertools
import re
import struct
import sys
import types
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from .kernels import give_back, spread
from .shingles import chunks

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
#: A model file of more bytes than this is refused: it goes to every executor.
MODEL_BYTES = 64 << 20
MARK = "▁"
#: Piece types and model types of the file format (fixed values).
NORMAL, UNKNOWN, CONTROL, USER, UNUSED, BYTE = 1, 2, 3, 4, 5, 6
UNIGRAM, BPE = 1, 2


def wire_fields(data: bytes) -> Iterator[tuple[int, int | bytes]]:
    """Field numbers and values of one protobuf message: integers, or bytes for all else."""

    def varint(at: int) -> tuple[int, int]:
        value = shift = 0
        while True:
            b = data[at]
            at += 1
            value |= (b & 0x7F) << shift
            shift += 7
            if b < 0x80:
                return value, at

    at = 0
    while at < len(data):
        key, at = varint(at)
        kind = key & 7
        if kind == 0:
            value, at = varint(at)
        else:
            if kind == 2:
                size, at = varint(at)
            else:
                size = {1: 8, 5: 4}[kind]
            value, at = data[at : at + size], at + size
        yield key >> 3, value


@dataclass(frozen=True)
class PieceModel:
    pieces: list[tuple[str, float, int]]
    kind: int
    byte_fallback: bool
    charsmap: bytes
    dummy_prefix: bool
    drop_extra_space: bool
    escape_space: bool

    @classmethod
    def parse(cls, data: bytes) -> PieceModel:
        pieces, trainer, normaliser = [], {}, {}
        for field, value in wire_fields(data):
            if field == 1:
                own = dict(wire_fields(value))
                pieces.append((own[1].decode(), struct.unpack("<f", own[2])[0] if 2 in own else 0.0, own.get(3, NORMAL)))
            elif field == 2:
                trainer = dict(wire_fields(value))
            elif field == 3:
                normaliser = dict(wire_fields(value))
        return cls(
            pieces,
            trainer.get(3, UNIGRAM),
            bool(trainer.get(35, 0)),
            normaliser.get(2, b""),
            bool(normaliser.get(3, 1)),
            bool(normaliser.get(4, 1)),
            bool(normaliser.get(5, 1)),
        )

    @property
    def unknown(self) -> int:
        return next(i for i, p in enumerate(self.pieces) if p[2] == UNKNOWN)

    def merges(self) -> list[tuple[str, str]]:
        """Pairs that join to a piece, best pieces first."""
        rank = {p: (-score, i) for i, (p, score, kind) in enumerate(self.pieces) if kind in (NORMAL, USER, UNUSED)}
        found = []
        for piece, order in rank.items():
            for cut in range(1, len(piece)):
                if (left := piece[:cut]) in rank and (right := piece[cut:]) in rank:
                    found.append((order, rank[left], rank[right], left, right))
        found.sort()
        return [x[3:] for x in found]

    @cached_property
    def splits(self) -> bool:
        return not any(MARK in p.lstrip(MARK) for p, _, _ in self.pieces) and self.escape_space and not any(k == USER for _, _, k in self.pieces)

    def tokenizer(self, whole: bool = True):
        """whole: with normaliser, splitting and prefix; else for words that are normalised already."""
        from tokenizers import AddedToken, Regex, Tokenizer, decoders, models, normalizers, pre_tokenizers

        vocab = {p: i for i, (p, _, _) in enumerate(self.pieces)}
        unknown = self.pieces[self.unknown][0]
        if self.kind == UNIGRAM:
            low = min(s for _, s, k in self.pieces if k == NORMAL)
            # pieces that the model never takes from text must lose against every way around them
            scores = [(p, s if k in (NORMAL, USER) else low - 1e4) for p, s, k in self.pieces]
            out = Tokenizer(models.Unigram(scores, self.unknown, self.byte_fallback))
        elif self.kind == BPE:
            out = Tokenizer(models.BPE(vocab, self.merges(), unk_token=unknown, fuse_unk=True, byte_fallback=self.byte_fallback))
        else:
            raise ValueError("the model is neither unigram nor byte-pair")
        own = [p for p, _, k in self.pieces if k == USER]
        if own:
            out.add_tokens([AddedToken(p, normalized=True, special=False) for p in own])
        tail = []
        if whole:
            steps = [normalizers.Precompiled(self.charsmap)] if self.charsmap else []
            if self.drop_extra_space:
                steps += [normalizers.Strip(), normalizers.Replace(Regex(" {2,}"), " ")]
            if self.dummy_prefix:
                steps.append(normalizers.Prepend(MARK if self.escape_space else " "))
            if self.escape_space:
                steps.append(normalizers.Replace(" ", MARK))
            if steps:
                out.normalizer = normalizers.Sequence(steps)
            if self.splits:
                out.pre_tokenizer = pre_tokenizers.Split(Regex(f"{MARK}*[^{MARK}]+|{MARK}+"), "isolated")
            if self.dummy_prefix:
                tail = [decoders.Strip(" ", 1, 0)]
        out.decoder = decoders.Sequence([decoders.Replace(MARK, " "), decoders.ByteFallback(), decoders.Fuse(), *tail])
        return out


class _Numbers(dict):
    """Numbers words as they come; `fresh` holds those since the last look."""

    def __init__(self):
        self.fresh: list[str] = []

    def __missing__(self, word: str) -> int:
        self.fresh.append(word)
        n = self[word] = len(self)
        return n


class Codec:
    """A worker's tokenizer, with the words that it has met.

    A word is named without its marker if it has one, at its front; other stretches are named as they are.
    """

    KEPT, KEPT_CHARS, RESTING = 300_000, 6 << 20, 50_000

    def __init__(self, data: bytes, verify: bool):
        self.model = PieceModel.parse(data)
        self.word = self.model.tokenizer(whole=False)
        self.is_byte = np.array([k == BYTE for _, _, k in self.model.pieces])
        self.reference = None
        if verify:
            import sentencepiece

            self.reference = sentencepiece.SentencePieceProcessor(model_proto=data)
        self._forget()

    @cached_property
    def whole(self):
        """With normaliser and splitting; most models never need it."""
        return self.model.tokenizer()

    def _forget(self) -> None:
        self.known, self.chars = _Numbers(), 0
        self.ids, self.end = np.zeros(0, np.int32), np.zeros(1, np.int64)
        self.back, self.agrees = np.zeros(0, bool), np.zeros(0, bool)
        self.uses = np.zeros(0, np.int64)

    def rest(self) -> None:
        """Between tasks a worker holds little: it may wait beside others that need the memory."""
        if len(self.known) > self.RESTING:
            self._trim(self.RESTING)
        give_back()

    def _trim(self, most: int) -> None:
        """Keep the words that were used most, and a third of the characters."""
        names = list(self.known)
        best = np.argsort(-self.uses, kind="stable")[:most]
        best = best[np.cumsum([len(names[i]) for i in best.tolist()]) <= self.KEPT_CHARS // 3]
        old_ids, old_end = self.ids, self.end
        back, agrees, uses = self.back[best], self.agrees[best], self.uses[best] // 2
        self._forget()
        for i in best.tolist():
            dict.__setitem__(self.known, names[i], len(self.known))
        size = old_end[best + 1] - old_end[best]
        self.ids, self.end = old_ids[spread(old_end[best], size)], np.concatenate([[0], np.cumsum(size)])
        self.back, self.agrees, self.uses = back, agrees, uses
        self.chars = sum(map(len, self.known))

    def _meet(self, words: list[str]) -> None:
        """Encode and check the words that were just numbered."""
        full = [w if MARK in w or not w else MARK + w for w in words] if self.model.dummy_prefix else words
        got = [e.ids for e in self.word.encode_batch_fast(full, add_special_tokens=False)]
        text = self.word.decode_batch(got, skip_special_tokens=False)
        back = np.array([t == w.replace(MARK, " ") for w, t in zip(full, text, strict=True)], bool)
        agrees = np.ones(len(words), bool)
        if self.reference is not None:
            # the reference puts a marker in front itself
            plain = [w[1:].replace(MARK, " ") if w[:1] == MARK else w for w in full] if self.model.dummy_prefix else [w.replace(MARK, " ") for w in full]
            told = self.reference.encode(plain, num_threads=1)
            if self.model.dummy_prefix and MARK in full:  # nothing is left of a lone marker: ask for it behind a word
                told[full.index(MARK)] = self.reference.encode("a ")[len(self.reference.encode("a")) :]
            agrees[:] = [x == y for x, y in zip(got, told, strict=True)]
        size = np.fromiter(map(len, got), np.int64, len(got))
        self.ids = np.concatenate([self.ids, np.fromiter(itertools.chain.from_iterable(got), np.int32, int(size.sum()))])
        self.end = np.concatenate([self.end, self.end[-1] + np.cumsum(size)])
        self.back, self.agrees = np.concatenate([self.back, back]), np.concatenate([self.agrees, agrees])
        self.chars += sum(map(len, words))

    def _words(self, text: str) -> list[str]:
        m = self.model
        if m.dummy_prefix and not m.charsmap and not m.drop_extra_space and MARK not in text:
            words = text.split(" ")
            if "" not in words:
                return words
        if m.charsmap or m.drop_extra_space:
            norm = self.whole.normalizer.normalize_str(text) if text else ""
        else:
            norm = (MARK if m.dummy_prefix and text else "") + text.replace(" ", MARK)
        found = re.findall(f"{MARK}*[^{MARK}]+|{MARK}+", norm)
        if not m.dummy_prefix:
            return found
        return [w[1:] if w[:1] == MARK and len(w) > 1 and w[1] != MARK else w for w in found]

    def _together(self, words: list[str]) -> str:
        """The normalised text that a text's words make."""
        if not self.model.dummy_prefix or not words:
            return "".join(words)
        joined = MARK.join(words)
        if joined.count(MARK) == len(words) - 1 and "" not in words:
            return MARK + joined
        return "".join([w if MARK in w or not w else MARK + w for w in words])

    def encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """All ids, how many each text has, whether each decodes to its text, and agrees with the reference."""
        if not self.model.splits:
            got = [e.ids for e in self.whole.encode_batch_fast(texts, add_special_tokens=False)]
            back = np.array([a == b for a, b in zip(texts, self.whole.decode_batch(got, skip_special_tokens=False), strict=True)], bool)
            agrees = np.array([a == b for a, b in zip(got, self.reference.encode(texts), strict=True)], bool) if self.reference else np.ones(len(got), bool)
            return np.array(list(itertools.chain.from_iterable(got)), np.int32), np.array([len(x) for x in got], np.int64), back, agrees
        if len(self.known) > self.KEPT or self.chars > self.KEPT_CHARS:
            self._trim(self.KEPT // 3)
        rows = [self._words(t) for t in texts]
        count = np.fromiter(map(len, rows), np.int64, len(rows))
        words = np.fromiter(map(self.known.__getitem__, itertools.chain.from_iterable(rows)), np.int64, int(count.sum()))
        if self.known.fresh:
            fresh, self.known.fresh = self.known.fresh, []
            self._meet(fresh)
            self.uses = np.concatenate([self.uses, np.zeros(len(fresh), np.int64)])
        self.uses += np.bincount(words, minlength=len(self.uses))
        size = self.end[words + 1] - self.end[words]
        ids = self.ids[spread(self.end[words], size)]
        upto, at = np.concatenate([[0], np.cumsum(size)]), np.concatenate([[0], np.cumsum(count)])
        lost, off = np.concatenate([[0], np.cumsum(~self.back[words])]), np.concatenate([[0], np.cumsum(~self.agrees[words])])
        whole = [self._together(r) for r in rows]
        start = 1 if self.model.dummy_prefix else 0
        back = (np.diff(lost[at]) == 0) & np.array([w[start:].replace(MARK, " ") == t for w, t in zip(whole, texts, strict=True)], bool)
        agrees = np.diff(off[at]) == 0
        if self.reference is not None:
            agrees &= np.array([w == n for w, n in zip(whole, self.reference.normalize(texts), strict=True)], bool)
        return ids, np.diff(upto[at]), back, agrees


def _codec(data: bytes, verify: bool = False) -> Codec:
    """The worker's codec, built once a process: functions travel by value, so their own globals don't last."""
    held = sys.modules.setdefault("_twigmine_worker", types.ModuleType("_twigmine_worker"))
    key = hashlib.sha256(data).digest(), verify
    if getattr(held, "codec_key", None) != key:
        held.codec, held.codec_key = Codec(data, verify), key
    return held.codec


def load_model(spark: SparkSession, path: str = MODEL) -> bytes:
    """The file's bytes, from a local path or any store that Spark reads."""
    import os

    if os.path.isfile(path):
        with open(path, "rb") as f:
            data = f.read(MODEL_BYTES + 1)
    else:
        data = bytes(spark.read.format("binaryFile").load(path).select("content").first()[0])
    if len(data) > MODEL_BYTES:
        raise ValueError(f"a model of over {MODEL_BYTES} bytes")
    return data


COLUMNS = [("token_ids", pa.list_(pa.int32()), "array<int>"), ("n_tokens", pa.int32(), "int"), ("n_byte_pieces", pa.int32(), "int"), ("round_trip", pa.bool_(), "boolean"), ("parity", pa.bool_(), "boolean")]


def _encode(data: bytes, verify: bool, keep_text: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = _codec(data, verify)
        for whole in batches:
            for batch in chunks(whole, limit=1 << 20):
                texts = batch.column("text").to_pylist()
                flat, size, back, agrees = codec.encode([x or "" for x in texts])
                end = np.concatenate([[0], np.cumsum(size)])
                bytes_upto = np.concatenate([[0], np.cumsum(codec.is_byte[flat])])
                missing = batch.column("text").is_null()
                none = np.array(missing)
                flag = lambda x, on=True: pa.array(x, pa.bool_(), mask=none if on else np.ones(len(x), bool))  # noqa: B023, E731
                new = {
                    "token_ids": pa.ListArray.from_arrays(pa.array(end, pa.int32()), pa.array(flat), mask=missing),
                    "n_tokens": pa.array(size, pa.int32()),
                    "n_byte_pieces": pa.array(np.diff(bytes_upto[end]), pa.int32()),
                    "round_trip": flag(back),
                    "parity": flag(agrees, verify),
                }
                names = [n for n in batch.schema.names if n not in new and (keep_text or n != "text")]
                yield pa.RecordBatch.from_arrays([*[batch.column(n) for n in names], *[new[n].cast(t) for n, t, _ in COLUMNS]], names=[*names, *[n for n, _, _ in COLUMNS]])
        codec.rest()

    return run


def encode(docs: DataFrame, model: bytes, verify: bool = True, keep_text: bool = True) -> DataFrame:
    """docs with token_ids, n_tokens, n_byte_pieces, round_trip (decoding gives the text again) and parity."""
    kept = [f for f in docs.schema if f.name not in {n for n, _, _ in COLUMNS} and (keep_text or f.name != "text")]
    schema = T.StructType([*kept, *T.StructType.fromDDL(", ".join(f"{n} {d}" for n, _, d in COLUMNS))])
    return docs.mapInArrow(_encode(model, verify, keep_text), schema)


def _decode(data: bytes):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = _codec(data, True).whole
        for batch in batches:
            ids = batch.column("token_ids").to_pylist()
            texts = tokenizer.decode_batch([x or [] for x in ids], skip_special_tokens=False)
            names = [n for n in batch.schema.names if n != "decoded"]
            yield pa.RecordBatch.from_arrays([*[batch.column(n) for n in names], pa.array([None if i is None else t for i, t in zip(ids, texts, strict=True)], pa.string())], names=[*names, "decoded"])

    return run


def decode(rows: DataFrame, model: bytes) -> DataFrame:
    """rows(token_ids, ...) with `decoded`."""
    schema = T.StructType([*[f for f in rows.schema if f.name != "decoded"], T.StructField("decoded", T.StringType())])
    return rows.mapInArrow(_decode(model), schema)


def op3_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return encode(docs, load_model(spark), keep_text=False).select("doc_id", "n_tokens", "n_byte_pieces", "round_trip", "parity", "token_ids")


QUERIES = {"op3_sentencepiece": op3_sentencepiece}
SQL: dict[str, str] = {}
