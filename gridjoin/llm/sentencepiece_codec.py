"""SentencePiece encoding and decoding on the tokenizers library.

A small reader parses the model's protobuf wire format; from it the normaliser, the marker for spaces, the piece scores and
the byte fallback are rebuilt as a tokenizers pipeline, for unigram models and for models of ranked merges. Batches are
encoded by the library's own threads. Parity with the sentencepiece library's own processor is verified as texts are encoded:
every word that a worker meets is encoded by both libraries once, and so is every text that is encoded whole; the ids of every
text are decoded and compared with it. parity() compares the decoders too.
"""

from __future__ import annotations

import hashlib
import os
import struct
import threading
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import sentencepiece
from pyspark.sql import DataFrame

from gridjoin.llm._common import picked, slices

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
MARK = "▁"
KEEP = 120_000  # words whose ids a worker keeps between batches
# Field numbers and codes of the model format.
UNIGRAM, BPE = 1, 2
NORMAL, UNKNOWN, CONTROL, USER, UNUSED, BYTE = 1, 2, 3, 4, 5, 6


def _fields(data: bytes):
    """(number, value) of a message; lengths, varints and fixed-width values of the wire format."""
    at = 0

    def varint() -> int:
        nonlocal at
        out = shift = 0
        while True:
            b = data[at]
            at += 1
            out |= (b & 127) << shift
            shift += 7
            if b < 128:
                return out

    while at < len(data):
        key = varint()
        kind = key & 7
        if kind == 0:
            yield key >> 3, varint()
        elif kind == 2:
            n = varint()
            yield key >> 3, data[at : at + n]
            at += n
        elif kind in (1, 5):
            n = 8 if kind == 1 else 4
            yield key >> 3, data[at : at + n]
            at += n
        else:
            raise ValueError(f"wire type {kind} is not part of the model format")


@dataclass
class Model:
    pieces: list[str] = field(default_factory=list)
    scores: list[float] = field(default_factory=list)
    kinds: list[int] = field(default_factory=list)
    type: int = UNIGRAM
    byte_fallback: bool = False
    unknown: int = 0
    split_space: bool = True
    space_behind: bool = False
    charsmap: bytes = b""
    dummy_prefix: bool = True
    trim_spaces: bool = True
    escape_spaces: bool = True


def read_model(data: bytes) -> Model:
    out = Model()
    for number, value in _fields(data):
        if number == 1:
            piece, score, kind = "", 0.0, NORMAL
            for n, v in _fields(value):
                piece = v.decode() if n == 1 else piece
                score = struct.unpack("<f", v)[0] if n == 2 else score
                kind = v if n == 3 else kind
            out.pieces.append(piece)
            out.scores.append(score)
            out.kinds.append(kind)
        elif number == 2:
            named = {3: "type", 22: "split_space", 24: "space_behind", 35: "byte_fallback", 40: "unknown"}
            for n, v in _fields(value):
                if n in named:
                    setattr(out, named[n], v if named[n] in ("type", "unknown") else bool(v))
        elif number == 3:
            named = {2: "charsmap", 3: "dummy_prefix", 4: "trim_spaces", 5: "escape_spaces"}
            for n, v in _fields(value):
                if n in named:
                    setattr(out, named[n], v if n == 2 else bool(v))
    return out


def merges(model: Model) -> list[tuple[str, str]]:
    """Ranked merges: every way to make a piece of two pieces, pieces of higher score first."""
    rank = {p: i for i, p in enumerate(model.pieces)}
    usable = [k in (NORMAL, USER) for k in model.kinds]
    out = []
    for piece, score, ok in zip(model.pieces, model.scores, usable):
        if ok and len(piece) > 1:
            own = [(piece[:i], piece[i:]) for i in range(1, len(piece)) if piece[:i] in rank and piece[i:] in rank]
            out += [(-score, rank[a], rank[b], a, b) for a, b in own]
    return [(a, b) for *_, a, b in sorted(out)]


def normalised(model: Model) -> bool:
    """Whether the model changes characters or trims spaces."""
    return bool(model.charsmap) or model.trim_spaces


def build(model: Model):
    """A tokenizers pipeline that encodes as the model does."""
    from tokenizers import AddedToken, Regex, Tokenizer, decoders, models, normalizers, pre_tokenizers

    if model.space_behind or not model.escape_spaces:
        raise ValueError("only models with the space marker in front of words are supported")
    if model.type == UNIGRAM:
        core = models.Unigram(list(zip(model.pieces, model.scores)), unk_id=model.unknown, byte_fallback=model.byte_fallback)
    elif model.type == BPE:
        core = models.BPE({p: i for i, p in enumerate(model.pieces)}, merges(model), unk_token=model.pieces[model.unknown], fuse_unk=True, byte_fallback=model.byte_fallback)
    else:
        raise ValueError("only unigram and merge models are supported")
    out = Tokenizer(core)
    steps = [normalizers.Precompiled(model.charsmap)] if model.charsmap else []
    if model.trim_spaces:
        steps += [normalizers.Replace(Regex("^ +"), ""), normalizers.Replace(Regex(" +$"), ""), normalizers.Replace(Regex(" {2,}"), " ")]
    steps.append(normalizers.Replace(" ", MARK))
    if model.dummy_prefix and normalised(model):  # the prefix stands in front of what normalisation leaves
        steps.append(normalizers.Prepend(MARK))
    out.normalizer = normalizers.Sequence(steps)
    inner = any(MARK in p.lstrip(MARK) for p, k in zip(model.pieces, model.kinds) if k in (NORMAL, USER))
    if not inner:  # then no merge crosses the place before a run of markers
        out.pre_tokenizer = pre_tokenizers.Split(Regex(f"{MARK}*[^{MARK}]+|{MARK}+"), "isolated")
    out.decoder = decoders.Sequence([decoders.ByteFallback(), decoders.Fuse(), decoders.Replace(MARK, " ")])
    user = [AddedToken(p, normalized=False) for p, k in zip(model.pieces, model.kinds) if k == USER]
    if user:
        out.add_tokens(user)
    return out


class Codec:
    """encode() and decode() of lists of texts; reads the model where it runs and keeps it."""

    _kept: dict[str, Codec] = {}
    _lock = threading.Lock()

    def __init__(self, path: str = MODEL):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "true")
        os.environ.setdefault("RAYON_NUM_THREADS", "2")
        with open(path, "rb") as f:
            data = f.read()
        self.model = read_model(data)
        self.other = sentencepiece.SentencePieceProcessor(model_proto=data)
        self.tokenizer = build(self.model)
        self.bytes = np.zeros(len(self.model.pieces), bool)
        self.bytes[[i for i, k in enumerate(self.model.kinds) if k == BYTE]] = True
        self.marked = np.array([p.startswith(MARK) for p in self.model.pieces])
        spelled = [bytes([int(p[3:5], 16)]) if k == BYTE else b"" if k == CONTROL else " \u2047 ".encode() if k == UNKNOWN else p.replace(MARK, " ").encode() for p, k in zip(self.model.pieces, self.model.kinds)]
        self.spelled = np.frombuffer(b"".join(spelled), np.uint8)
        self.lengths = np.array([len(x) for x in spelled], np.int64)
        self.begin = np.cumsum(self.lengths) - self.lengths
        self.memo = pa.array([], pa.large_string()), np.zeros(0, np.int32), np.zeros(1, np.int64), np.zeros(0, bool)

    @classmethod
    def at(cls, path: str) -> Codec:
        with cls._lock:
            if path not in cls._kept:
                cls._kept[path] = cls(path)
            return cls._kept[path]

    def _prefixed(self, text: str) -> str:
        """The model's space in front of the first word, unless nothing but spaces is there."""
        if not self.model.dummy_prefix:
            return text
        return " " + text if text else text

    def encode(self, texts: list[str | None]) -> list[list[int]]:
        if self.model.dummy_prefix and not normalised(self.model):
            ready = [self._marked(t or "") for t in texts]
        else:
            ready = [t or "" for t in texts]
        return [e.ids for e in self.tokenizer.encode_batch_fast(ready, add_special_tokens=False)]

    def _marked(self, text: str) -> str:
        text = self._prefixed(text)
        return MARK + text[1:] if text else text

    def decode(self, ids: list[list[int]]) -> list[str]:
        out = self.tokenizer.decode_batch(ids, skip_special_tokens=False)
        return [x[1:] if self.model.dummy_prefix and x[:1] == " " else x for x in out]


    def _plain(self) -> bool:
        """Whether texts fall apart at single spaces: pieces hold the marker in front only and nothing else is normalised."""
        inner = any(MARK in p.lstrip(MARK) for p, k in zip(self.model.pieces, self.model.kinds) if k in (NORMAL, USER))
        return self.model.dummy_prefix and not (inner or self.model.charsmap or self.model.trim_spaces or USER in self.model.kinds)

    def agrees(self, texts: list[str], ids: list[list[int]]) -> np.ndarray:
        """For each text whether the sentencepiece library gives these ids."""
        return np.array([a == b for a, b in zip(ids, self.other.encode(texts, num_threads=1))], bool)

    def encode_column(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """All ids of a string column end to end, the row offsets into them, and for each row whether parity holds.

        A word that occurs many times is encoded once per call; rows with runs of spaces go to the library as they are.
        """
        column = pc.fill_null(column.cast(pa.large_string()), "")
        if not self._plain():
            return self._whole(column.to_pylist())
        column = pc.replace_substring(column, MARK, " ")
        odd = pc.or_(pc.match_substring(column, "  "), pc.or_(pc.starts_with(column, " "), pc.or_(pc.ends_with(column, " "), pc.equal(column, "")))).to_numpy(zero_copy_only=False)
        rows = np.flatnonzero(~odd)
        words = pc.split_pattern(column.take(pa.array(rows)), " ")
        coded = pc.dictionary_encode(words.values[words.offsets[0].as_py() : words.offsets[-1].as_py()]) if len(rows) else None
        n_words = np.diff(words.offsets.to_numpy())
        ids = np.zeros(0, np.int32)
        lengths, good = np.zeros(len(column), np.int64), np.ones(len(column), bool)
        if len(rows):
            flat, at, place, wrong = self._known(coded.dictionary)
            index = place[coded.indices.to_numpy()]
            each = (at[1:] - at[:-1])[index]
            ids = flat[_ranges(at[index], each)]
            ends, first = np.concatenate([[0], np.cumsum(each)]), np.concatenate([[0], np.cumsum(n_words)])
            lengths[rows] = np.diff(ends[first])
            if wrong.any():
                good[rows] = np.diff(np.concatenate([[0], np.cumsum(wrong[index])])[first]) == 0
        if odd.any():
            more, cut, fine = self._whole(column.take(pa.array(np.flatnonzero(odd))).to_pylist())
            lengths[odd], good[odd] = np.diff(cut), fine
            offsets = np.concatenate([[0], np.cumsum(lengths)])
            out = np.empty(offsets[-1], np.int32)
            out[_ranges(offsets[:-1][~odd], lengths[~odd])] = ids
            out[_ranges(offsets[:-1][odd], lengths[odd])] = more
            return out, offsets, good
        return ids, np.concatenate([[0], np.cumsum(lengths)]), good

    def _whole(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        found = self.encode(texts)
        return np.array([i for x in found for i in x], np.int32), np.concatenate([[0], np.cumsum([len(x) for x in found], dtype=np.int64)]), self.agrees(texts, found)

    def _known(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Ids of all kept words end to end, their offsets, the place of each given word, and kept words without parity; keeps at
        most KEEP words."""
        kept, flat, at, wrong = self.memo
        place = pc.index_in(words, value_set=kept)
        new = words.filter(pc.is_null(place))
        if len(new):
            more, cut, bad = self._words(new.to_pylist())
            if len(kept) + len(new) > KEEP:
                more, cut, bad = self._words(words.to_pylist())
                kept, flat, at, wrong = words, more, cut, bad
            else:
                kept, flat, at, wrong = pa.concat_arrays([kept, new]), np.concatenate([flat, more]), np.concatenate([at, at[-1] + cut[1:]]), np.concatenate([wrong, bad])
            self.memo = kept, flat, at, wrong
            place = pc.index_in(words, value_set=kept)
        return flat, at, place.to_numpy(zero_copy_only=False).astype(np.int64), wrong

    def _words(self, words: list[str], group: int = 2000) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Ids of words that each follow a space: many are laid end to end, and a word begins at each piece with the marker.
        Words of a line for which parity fails are compared one by one."""
        parts = [words[i : i + group] for i in range(0, len(words), group)]
        found = self.encode([" ".join(p) for p in parts])
        fine = self.agrees([" ".join(p) for p in parts], found)
        bad = [np.zeros(len(p), bool) if ok else ~self.agrees(p, self.encode(p)) for p, ok in zip(parts, fine)]
        flat = np.concatenate([*(np.array(x, np.int32) for x in found), np.zeros(0, np.int32)])
        return flat, np.append(np.flatnonzero(self.marked[flat]), len(flat)), np.concatenate([*bad, np.zeros(0, bool)])

    def decode_flat(self, ids: np.ndarray, offsets: np.ndarray) -> list[bytes]:
        """Bytes of the texts whose ids lie end to end: pieces' bytes are gathered, byte pieces are single bytes."""
        each = self.lengths[ids]
        out = self.spelled[_ranges(self.begin[ids], each)]
        ends = np.concatenate([[0], np.cumsum(each)])[offsets]
        skip = 1 if self.model.dummy_prefix else 0
        data = out.tobytes()
        return [data[a + (skip if data[a : a + 1] == b" " else 0) : b] for a, b in zip(ends[:-1].tolist(), ends[1:].tolist())]


def _ranges(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """start, start + 1, ... for each start, end to end."""
    ends = np.cumsum(lengths)
    total = int(ends[-1]) if len(ends) else 0
    return np.arange(total, dtype=np.int64) + np.repeat(starts - (ends - lengths), lengths)


def parity(texts: list[str], path: str = MODEL) -> int:
    """How many texts the sentencepiece library encodes or decodes otherwise."""
    own, other = Codec.at(path), sentencepiece.SentencePieceProcessor(model_file=path)
    mine = own.encode(texts)
    return sum(a != b or c != d for a, b, c, d in zip(mine, other.encode(texts), own.decode(mine), other.decode(mine)))


SCHEMA = "doc_id long, n_tokens long, n_byte_tokens long, ids_sha256 string, decoded_ok boolean, parity_ok boolean"


def _encode(path: str, keep: bool):
    def run(batches):
        codec = Codec.at(path)
        names = [x.split()[0] for x in SCHEMA.split(", ")] + ["ids"] * keep
        for batch in batches:
            for part in slices(batch, size=2 << 20):
                texts = part.column("text")
                ids, offsets, agrees = codec.encode_column(texts)
                back = codec.decode_flat(ids, offsets)
                data = ids.astype("<i4").tobytes()
                sums = [hashlib.sha256(data[4 * a : 4 * b]).hexdigest() for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist())]
                plain = [(t or "").replace(MARK, " ").encode("utf-8", "surrogatepass") for t in texts.to_pylist()]
                rare = np.concatenate([[0], np.cumsum(codec.bytes[ids])])[offsets]
                columns = [part.column("doc_id"), pa.array(np.diff(offsets)), pa.array(np.diff(rare).astype(np.int64)), pa.array(sums, pa.string()), pa.array([a == b for a, b in zip(plain, back)], pa.bool_()), pa.array(agrees)]
                if keep:
                    columns.append(pa.ListArray.from_arrays(pa.array(offsets.astype(np.int32)), pa.array(ids, pa.int32())))
                yield pa.RecordBatch.from_arrays(columns, names)

    return run


def encoded(docs: DataFrame, path: str = MODEL, ids: bool = True) -> DataFrame:
    """docs(doc_id, text, ...) -> one row for each row: numbers of tokens and of byte tokens, checksum of the ids (32 bits
    each, little end first), whether decoding gives the text back (the marker character counts as a space), whether the
    sentencepiece library encodes the text's words (or the whole text) alike, and the ids.

    Null and empty texts have no tokens; null and repeated ids stay; other columns are ignored; an empty table gives no rows.
    path names a model file that every executor can read.
    """
    return picked(docs, doc_id="long", text="string").mapInArrow(_encode(path, ids), SCHEMA + (", ids array<int>" if ids else ""))
