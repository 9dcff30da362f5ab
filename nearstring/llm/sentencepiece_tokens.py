"""SentencePiece models on the tokenizers library: encode, decode, check parity.

The model file's protobuf is parsed here; the normaliser flags, the space marker,
the piece scores and the byte fallback are rebuilt as a tokenizers pipeline.
Unigram models keep their scores; for BPE models the merges are recovered from
the scores. A model that the rebuilt pipeline could not follow exactly (a
character map, pieces that run across a space, pieces of unknown characters) is
refused rather than approximated.

Texts are cut before each space marker, which is safe as no accepted model has a
piece with a marker after another character. Runs of markers, whose pieces all
share one lowest score, are then joined left to right as the score ties demand.

Defined results: null and empty texts have no tokens and decode to the empty
string; any other text decodes to itself, but for the marker character, which
decodes to a space. Repeated rows encode alike. Empty tables give no rows and
extra columns are ignored. Control strings inside a text are ordinary text.
"""

from __future__ import annotations

import os
import struct
from collections.abc import Iterator
from dataclasses import dataclass
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from ._common import Shipped, pieces, table, worker_cache

MODEL_FILE = "/opt/tokenizers/piece_bpe_32k.model"
MARK = "▁"
#: Characters encoded by one call, and of one segment of a long text; tokens decoded by one call.
BATCH_CHARS = 500_000
BATCH_TOKENS = 150_000
#: Threads of the tokenizers library in each worker.
THREADS = 2
#: Piece types and model types of the file format.
NORMAL, UNKNOWN, USER, BYTE = 1, 2, 4, 6
UNIGRAM, BPE = 1, 2


def _varint(data: bytes, at: int) -> tuple[int, int]:
    value = shift = 0
    while True:
        byte = data[at]
        at += 1
        value |= (byte & 127) << shift
        if byte < 128:
            return value, at
        shift += 7


def _message(data: bytes) -> Iterator[tuple[int, object]]:
    """(field number, value) of one protobuf message; nested messages stay bytes."""
    at = 0
    while at < len(data):
        key, at = _varint(data, at)
        kind = key & 7
        if kind == 0:
            value, at = _varint(data, at)
        elif kind == 2:
            size, at = _varint(data, at)
            value, at = data[at : at + size], at + size
        elif kind in (1, 5):
            size, form = (8, "<d") if kind == 1 else (4, "<f")
            value, at = struct.unpack(form, data[at : at + size])[0], at + size
        else:
            raise ValueError(f"not a model file: wire type {kind}")
        yield key >> 3, value


@dataclass(frozen=True)
class Model:
    pieces: tuple[tuple[str, float, int], ...]
    kind: int
    byte_fallback: bool
    prefix: bool
    squeeze: bool


def parse(data: bytes) -> Model:
    pieces, trainer, normal = [], {}, {}
    for field, value in _message(data):
        if field == 1:
            p = dict(_message(value))
            pieces.append((p[1].decode("utf-8"), p.get(2, 0.0), p.get(3, NORMAL)))
        elif field == 2:
            trainer = dict(_message(value))
        elif field == 3:
            normal = dict(_message(value))
    model = Model(tuple(pieces), trainer.get(3, UNIGRAM), bool(trainer.get(35, 0)), bool(normal.get(3, 1)), bool(normal.get(4, 1)))
    _accept(model, normal)
    return model


def _accept(model: Model, normal: dict) -> None:
    known = {p for p, _, kind in model.pieces if kind == NORMAL}
    refused = {
        "a character map": bool(normal.get(2)),
        "unescaped spaces": not normal.get(5, 1),
        "user-defined pieces": any(kind == USER for *_, kind in model.pieces),
        "a piece across a space": any(MARK in p.lstrip(MARK) for p in known),
        "a model type other than unigram or BPE": model.kind not in (UNIGRAM, BPE),
        "no byte fallback": not model.byte_fallback,
    }
    if model.kind == BPE:
        runs = [s for p, s, kind in model.pieces if kind == NORMAL and len(p) > 1 and set(p) == {MARK}]
        lowest = min((s for p, s, kind in model.pieces if kind == NORMAL and set(p) != {MARK}), default=0)
        refused |= {"a piece of unknown characters": any(c not in known for p in known for c in p), "space runs of mixed scores": bool(runs) and (len(set(runs)) > 1 or runs[0] >= lowest)}
    if found := [what for what, is_so in refused.items() if is_so]:
        raise ValueError("this model has " + ", ".join(found))


def backend(model: Model):
    """The tokenizers pipeline of a model."""
    from tokenizers import Tokenizer, decoders, models, normalizers, pre_tokenizers

    ids = {p: i for i, (p, _, _) in enumerate(model.pieces)}
    unknown = next(i for i, (*_, kind) in enumerate(model.pieces) if kind == UNKNOWN)
    if model.kind == UNIGRAM:
        core = models.Unigram([(p, s) for p, s, _ in model.pieces], unk_id=unknown, byte_fallback=True)
    else:
        known = {p: -s for p, s, kind in model.pieces if kind == NORMAL and not (len(p) > 1 and set(p) == {MARK})}
        merges = sorted((cost, ids[p], k) for p, cost in known.items() for k in range(1, len(p)) if p[:k] in known and p[k:] in known)
        pairs = [(model.pieces[i][0][:k], model.pieces[i][0][k:]) for _, i, k in merges]
        core = models.BPE(vocab=ids, merges=pairs, unk_token=model.pieces[unknown][0], byte_fallback=True, fuse_unk=False)
    made = Tokenizer(core)
    steps = [normalizers.Replace(" ", MARK)]
    if model.squeeze:
        from tokenizers import Regex

        steps = [normalizers.Replace(Regex("^ +| +$"), ""), normalizers.Replace(Regex(" {2,}"), " "), *steps]
    if model.prefix:
        steps.append(normalizers.Prepend(MARK))
    made.normalizer = normalizers.Sequence(steps)
    if model.kind == BPE:
        made.pre_tokenizer = pre_tokenizers.Split(MARK, "merged_with_next")
    # pieces are fused first, so that markers are replaced once in a text and not once in a piece
    made.decoder = decoders.Sequence([decoders.ByteFallback(), decoders.Fuse(), decoders.Replace(MARK, " "), *([decoders.Strip(" ", 1, 0)] if model.prefix else [])])
    return made


class Codec:
    """One model, ready to encode and decode lists of texts."""

    def __init__(self, data: bytes, threads: int = 1):
        os.environ["TOKENIZERS_PARALLELISM"] = "true" if threads > 1 else "false"
        os.environ.setdefault("RAYON_NUM_THREADS", str(threads))
        self.model = parse(data)
        self.made = backend(self.model)
        if not self.model.squeeze:  # the same steps on Python strings, without the library's offset tracking
            self.made.normalizer = None
        ids = {p: i for i, (p, _, kind) in enumerate(self.model.pieces) if kind == NORMAL}
        self.space = ids.get(MARK)
        plain = [self._bytes_of(p, kind) for p, _, kind in self.model.pieces]
        self.piece_bytes = np.frombuffer(b"".join(plain), dtype=np.uint8)
        self.piece_sizes = np.array([len(p) for p in plain], dtype=np.int64)
        self.piece_starts = np.cumsum(self.piece_sizes) - self.piece_sizes
        first = np.array([p[0] if p else 0 for p in plain])
        spelled = np.array([kind == BYTE for *_, kind in self.model.pieces])
        self.inner = spelled & (first >= 0x80) & (first < 0xC0)  # later bytes of a character
        self.marked = first == 0x20
        self.runs = {len(p): i for p, i in ids.items() if set(p) == {MARK}} if self.model.kind == BPE else {}

    def encode(self, texts: list[str | None]) -> list[np.ndarray]:
        """Token ids of each whole text; long texts go in segments cut at a space."""
        found: list[list[np.ndarray]] = [[] for _ in texts]
        parts, owner, size = [], [], 0

        def flush() -> None:
            for i, e in zip(owner, self.made.encode_batch_fast(parts, add_special_tokens=False)):
                found[i].append(np.array(e.ids, dtype=np.int32))
            parts.clear()
            owner.clear()

        for i, text in enumerate(texts):
            for part in self._segments(text or ""):
                if parts and size + len(part) > BATCH_CHARS:
                    flush()
                    size = 0
                parts.append(part if self.model.squeeze else (MARK if self.model.prefix else "") + part.replace(" ", MARK))
                owner.append(i)
                size += len(part)
        flush()
        out = []
        for text, ids in zip(texts, found):
            whole = ids[0] if len(ids) == 1 else np.concatenate([*ids, np.empty(0, np.int32)])
            out.append(self._joined(whole) if len(self.runs) > 1 and self._may_run(text) else whole)
        return out

    @staticmethod
    def _bytes_of(piece: str, kind: int) -> bytes:
        return bytes([int(piece[3:5], 16)]) if kind == BYTE else piece.replace(MARK, " ").encode("utf-8")

    def faithful(self, texts: list[str | None], ids: list[np.ndarray]) -> list[bool]:
        """Whether the bytes that each text's tokens stand for are the text's own, all texts in one gather."""
        flat = np.concatenate([*ids, np.empty(0, np.int32)])
        sizes = self.piece_sizes[flat]
        ends = np.cumsum(sizes)
        total = int(ends[-1]) if len(ends) else 0
        joined = self.piece_bytes[np.repeat(self.piece_starts[flat] - (ends - sizes), sizes) + np.arange(total)].tobytes()
        stops = np.concatenate([[0], ends])[np.cumsum([0, *map(len, ids)])].tolist()
        lead = 1 if self.model.prefix else 0
        mark = MARK.encode()
        return [joined[a + lead : b] == (t or "").encode("utf-8", "surrogatepass").replace(mark, b" ") for t, a, b in zip(texts, stops, stops[1:])]

    def round_trips(self, texts: list[str | None], ids: list[np.ndarray]) -> list[bool]:
        """Whether each text's ids decode to the text; the marker in a text stands for a space."""
        return [d == (t or "").replace(MARK, " ") for t, d in zip(texts, self.decode(ids))]

    def decode(self, ids: list[np.ndarray]) -> list[str]:
        """The text of each row's ids; at most BATCH_TOKENS go to one call, long rows in parts."""
        found: list[list[str]] = [[] for _ in ids]
        parts, owner, size = [], [], 0

        def flush() -> None:
            for (i, lead), text in zip(owner, self.made.decode_batch(parts, skip_special_tokens=False)):
                found[i].append(lead + text)
            parts.clear()
            owner.clear()

        for i, own in enumerate(ids):
            at = 0
            while at < len(own):
                if size >= BATCH_TOKENS:
                    flush()
                    size = 0
                end = self._whole_end(own, at + max(1, BATCH_TOKENS - size))
                # the decoder takes one leading space off each part, which is right for the first alone
                lead = " " if at and self.model.prefix and self.marked[own[at]] else ""
                parts.append(own[at:end].tolist())
                owner.append((i, lead))
                size += end - at
                at = end
        flush()
        return ["".join(x) for x in found]

    def _whole_end(self, own: np.ndarray, end: int) -> int:
        """The first place from ``end`` on that is not inside a character spelled out in bytes."""
        while end < len(own) and self.inner[own[end]]:
            end += 1
        return min(end, len(own))

    def _segments(self, text: str) -> Iterator[str]:
        if not text:
            return
        at = 0
        if self.model.kind == BPE and self.model.prefix and not self.model.squeeze:
            while len(text) - at > BATCH_CHARS:
                cut = text.rfind(" ", at, at + BATCH_CHARS)
                if cut <= at:
                    cut = text.find(" ", at + BATCH_CHARS)
                if cut < 0:
                    break
                yield text[at:cut] or MARK
                at = cut + 1  # the marker put before the next segment is this space
        yield text[at:]

    @staticmethod
    def _may_run(text: str | None) -> bool:
        return bool(text) and (text[0] == " " or "  " in text or MARK in text)

    def _joined(self, ids: np.ndarray) -> np.ndarray:
        """Join runs of lone markers: all such pieces tie, so the leftmost possible pair goes first."""
        lone = ids == self.space
        if not (lone[1:] & lone[:-1]).any():
            return ids
        edges = np.flatnonzero(np.diff(np.concatenate([[False], lone, [False]]).astype(np.int8)))
        out, at = [], 0
        for a, b in edges.reshape(-1, 2):
            out += [ids[at:a], np.array(self._run(int(b - a)), dtype=np.int32)]
            at = b
        return np.concatenate([*out, ids[at:]])

    def _run(self, n: int) -> list[int]:
        kept = worker_cache().setdefault("space runs", {})
        if (self.space, n) not in kept:
            done: list[int] = []
            rest, longest = n, max(self.runs)
            # the leftmost piece grows as long as it can, by one marker or, where that
            # length is no piece, by the piece its right neighbours make meanwhile
            while rest:
                size = 1
                while size < rest:
                    grown = next((g for g in range(1, min(rest, longest) - size + 1) if size + g in self.runs and g in self.runs), None)
                    if grown is None:
                        break
                    size += grown
                done.append(self.runs[size])
                rest -= size
            if len(kept) > 10_000:
                kept.clear()
            kept[(self.space, n)] = done
        return kept[(self.space, n)]


def _codec(shipped: Shipped, threads: int) -> Codec:
    kept = worker_cache()
    key = f"codec {shipped.key} {threads}"
    if key not in kept:
        kept[key] = Codec(shipped.get(), threads)
    return kept[key]


def model_bytes(path: str = MODEL_FILE, most: int = 64 << 20) -> bytes:
    """The model file, read where the job is submitted; its size is bounded before it is shipped."""
    if os.path.getsize(path) > most:
        raise ValueError(f"{path} is larger than {most} bytes")
    return Path(path).read_bytes()


def tokenize(docs: DataFrame, path: str = MODEL_FILE, threads: int = THREADS) -> DataFrame:
    """doc_id, n_tokens, ids of each whole text, and whether the ids decode to exactly the text."""
    shipped = Shipped(docs.sparkSession, model_bytes(path))

    def run(batches):
        codec = _codec(shipped, threads)
        for batch in pieces(batches, 1, BATCH_CHARS):
            own = batch.column(1).to_pylist()
            ids = codec.encode(own)
            same = codec.round_trips(own, ids)
            sizes = np.array([len(x) for x in ids], dtype=np.int64)
            flat = pa.array(np.concatenate([*ids, np.empty(0, np.int32)]), pa.int32())
            offsets = pa.array(np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32))
            del own, ids
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sizes), pa.ListArray.from_arrays(offsets, flat), pa.array(same, pa.bool_())], names=["doc_id", "n_tokens", "ids", "round_trip"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long, ids array<int>, round_trip boolean")


def detokenize(tokens: DataFrame, path: str = MODEL_FILE, threads: int = THREADS) -> DataFrame:
    """doc_id and the text that each row's ids decode to; null ids give the empty string."""
    shipped = Shipped(tokens.sparkSession, model_bytes(path))

    def run(batches):
        codec = _codec(shipped, threads)
        for batch in batches:
            ids = [np.array(x or [], dtype=np.int32) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(codec.decode(ids), pa.string())], names=["doc_id", "text"])

    return tokens.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")


def op10_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokenize(table(spark, sf_dir, "documents"))
