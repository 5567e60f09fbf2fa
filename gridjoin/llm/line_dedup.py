"""Line deduplication by a sharded minimal perfect hash.

Rows are dealt evenly into buckets, whatever their ids. Each bucket sends every distinct long line once, with the largest ids
of its documents that hold it (no more of them than decide whether the line counts as repeated), to the shard of the line's
hash. A shard builds a minimal perfect hash over the hashes of its repeated lines only (levels of bit arrays, each key set where
it collides with no other) and arrays of fingerprints, counts and ids in that order; all lines sent to the shard probe the
arrays, and fingerprints reject the others. What is found goes back to the bucket as a small index of the same kind, whose
arrays the lines of its documents probe. A line that a third of all documents hold costs a few ids for each bucket, and lines
are never joined with lines.
"""

from __future__ import annotations

import hashlib
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridjoin.llm._common import mix64, numbered, parts, picked, place, text_bytes

BUCKET_BYTES, SHARD_BYTES = 8 << 20, 8 << 20  # of text
LEAST_LENGTH, LEAST_DOCS = 40, 5
BLANK = b" \t\n\x0b\x0c\r"
NO_ID = -(1 << 63)  # stands for a null doc_id

SENT = "shard int, bucket int, keys binary, counts binary, ids binary"
BACK = "bucket int, keys binary, largest binary"
REPORT = "doc_id long, n_lines long, n_dropped long, kept_sha256 string"


def line_key(line: bytes) -> bytes | None:
    """Hash of a line's key, or None if the key is shorter than LEAST_LENGTH code points."""
    key = line.strip(BLANK)
    if len(key) < LEAST_LENGTH or (len(key) < 4 * LEAST_LENGTH and sum((b & 0xC0) != 0x80 for b in key) < LEAST_LENGTH):
        return None
    return blake2b(key.lower(), digest_size=16).digest()


class PerfectHash:
    """Minimal perfect hash of 128-bit keys given as two columns of 64 bits."""

    SPARE = 2  # bits for each key of a level

    def __init__(self, keys: np.ndarray):
        self.salt = 0
        while True:
            code = self._code(keys)
            if len(np.unique(code)) == len(code):
                break
            self.salt += 1
        self.levels, self.ranks, base = [], [], 0
        while len(code):
            size = max(64, -(-len(code) * self.SPARE // 64) * 64)
            at = self._place(code, len(self.levels), size)
            alone = np.bincount(at, minlength=size) == 1
            bits = np.packbits(alone, bitorder="little").view("<u8")
            ones = np.bitwise_count(bits).astype(np.int64)
            self.levels.append(bits)
            self.ranks.append(base + np.cumsum(ones) - ones)
            base += int(ones.sum())
            code = code[~alone[at]]
        self.size = base

    def _code(self, keys: np.ndarray) -> np.ndarray:
        return mix64(keys[:, 0] + np.uint64(self.salt)) ^ keys[:, 1]

    @staticmethod
    def _place(code: np.ndarray, level: int, size: int) -> np.ndarray:
        step = np.uint64(0x9E3779B97F4A7C15 * (level + 1) % (1 << 64))
        return ((mix64(code + step) >> np.uint64(11)) % np.uint64(size)).astype(np.int64)

    def __call__(self, keys: np.ndarray) -> np.ndarray:
        """Place of each key; keys outside the set get some place or -1."""
        code = self._code(keys)
        out, open_ = np.full(len(code), -1, np.int64), np.arange(len(code))
        for level, (bits, rank) in enumerate(zip(self.levels, self.ranks)):
            at = self._place(code[open_], level, 64 * len(bits))
            word, bit = bits[at >> 6], (at & 63).astype(np.uint64)
            hit = (word >> bit) & np.uint64(1) == 1
            below = np.bitwise_count(word & ((np.uint64(1) << bit) - np.uint64(1))).astype(np.int64)
            out[open_[hit]] = rank[at[hit] >> 6] + below[hit]
            open_ = open_[~hit]
            if not len(open_):
                break
        return out


class Index:
    """Fingerprints, counts and largest ids of distinct lines, in the order of their perfect hash."""

    def __init__(self, keys: np.ndarray, counts: np.ndarray, largest: np.ndarray):
        self.hash = PerfectHash(keys)
        at = self.hash(keys)
        self.prints, self.counts, self.largest = np.zeros(len(keys), np.uint64), np.zeros(len(keys), np.int64), np.zeros(len(keys), np.int64)
        self.prints[at] = keys[:, 1]
        self.counts[at], self.largest[at] = counts, largest

    def probe(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Count (0 if the line is unknown) and largest id. The place comes from both halves of a key and the fingerprint is
        64 bits long, so a foreign line passes with a probability of 2**-64 only."""
        if not len(self.prints):
            return np.zeros(len(keys), np.int64), np.zeros(len(keys), np.int64)
        at = self.hash(keys)
        known = at >= 0
        known[known] = self.prints[at[known]] == keys[known, 1]
        return np.where(known, self.counts[at], 0), self.largest[at]


def _key_array(data: bytes) -> np.ndarray:
    return np.frombuffer(data, "<u8").reshape(-1, 2)


def _ids(table: pa.Table, doc: str) -> list[int]:
    return [NO_ID if d is None else d for d in table.column(doc).to_pylist()]


def _long_lines(body: str | None) -> tuple[list[bytes], list[bytes | None]]:
    """Lines of a text and their keys."""
    lines = (body or "").encode("utf-8", "surrogatepass").split(b"\n")
    return lines, [line_key(x) for x in lines]


def _send(shards: int, doc: str, text: str, least_docs: int):
    def run(key: tuple[pa.Scalar, ...], docs: pa.Table) -> pa.Table:
        found: dict[bytes, set[int]] = {}
        for doc_id, body in zip(_ids(docs, doc), docs.column(text).to_pylist()):
            for k in _long_lines(body)[1]:
                if k is not None:
                    found.setdefault(k, set()).add(doc_id)
        by_shard: dict[int, list] = {}
        for k, ids in found.items():
            few = sorted(ids)[-least_docs:]
            by_shard.setdefault(int.from_bytes(k[:4], "little") % shards, []).append((k, few))
        rows = sorted(by_shard.items())
        return pa.table({
            "shard": pa.array([s for s, _ in rows], pa.int32()), "bucket": pa.array([key[0].as_py()] * len(rows), pa.int32()),
            "keys": pa.array([b"".join(k for k, _ in v) for _, v in rows], pa.binary()), "counts": pa.array([np.array([len(i) for _, i in v], "<i8").tobytes() for _, v in rows], pa.binary()),
            "ids": pa.array([np.array([d for _, i in v for d in i], "<i8").tobytes() for _, v in rows], pa.binary()),
        })

    return run


def build_index(keys: np.ndarray, counts: np.ndarray, ids: np.ndarray, least_docs: int) -> Index:
    """Index over the distinct keys that at least `least_docs` distinct ids hold; ids lie end to end, counts[i] for keys[i]."""
    owner = np.repeat(np.arange(len(keys)), counts)
    first, second = keys[owner, 0], keys[owner, 1]
    order = np.lexsort((ids, second, first))
    first, second, ids = first[order], second[order], ids[order]
    new_line = np.ones(len(ids), bool)
    new_line[1:] = (first[1:] != first[:-1]) | (second[1:] != second[:-1])
    new_id = new_line.copy()
    new_id[1:] |= ids[1:] != ids[:-1]
    at = np.flatnonzero(new_line)
    held = np.add.reduceat(new_id.astype(np.int64), at) if len(at) else np.zeros(0, np.int64)
    last = ids[np.append(at[1:], len(ids)) - 1] if len(at) else ids
    often = held >= least_docs
    return Index(np.stack([first[at], second[at]], 1)[often], held[often], last[often])


def _answer(least_docs: int):
    def run(key: tuple[pa.Scalar, ...], rows: pa.Table) -> pa.Table:
        keys = [_key_array(x) for x in rows.column("keys").to_pylist()]
        flat = lambda name: np.concatenate([np.frombuffer(x, "<i8") for x in rows.column(name).to_pylist()])
        index = build_index(np.concatenate(keys), flat("counts"), flat("ids"), least_docs)
        buckets, names, largest = [], [], []
        for bucket, own in zip(rows.column("bucket").to_pylist(), keys):
            count, last = index.probe(own)
            hit = count > 0
            if hit.any():
                buckets.append(bucket)
                names.append(own[hit].tobytes())
                largest.append(last[hit].astype("<i8").tobytes())
        return pa.table({"bucket": pa.array(buckets, pa.int32()), "keys": pa.array(names, pa.binary()), "largest": pa.array(largest, pa.binary())})

    return run


def _drop(report: bool, doc: str, text: str):
    def run(docs: pa.Table, answers: pa.Table) -> pa.Table:
        flat = lambda name, kind: np.concatenate([np.frombuffer(x, kind) for x in answers.column(name).to_pylist()] + [np.zeros(0, kind)])
        last = flat("largest", "<i8")
        index = Index(flat("keys", "<u8").reshape(-1, 2), np.ones(len(last), np.int64), last)
        ids, bodies = _ids(docs, doc), docs.column(text).to_pylist()
        texts = [_long_lines(body) for body in bodies]
        # All long lines of the bucket probe the arrays at once.
        at = [(i, j) for i, (_, keys) in enumerate(texts) for j, k in enumerate(keys) if k is not None] if len(last) else []
        gone: dict[int, set[int]] = {}
        if at:
            known, owner = index.probe(_key_array(b"".join(texts[i][1][j] for i, j in at)))
            for n in np.flatnonzero((known > 0) & (owner != np.array([ids[i] for i, _ in at], np.int64))).tolist():
                gone.setdefault(at[n][0], set()).add(at[n][1])
        kept, lines, dropped = [], [], []
        for i, (body, (every, _)) in enumerate(zip(bodies, texts)):
            stay = [x for j, x in enumerate(every) if j not in gone[i]] if i in gone else every
            lines.append(len(every))
            dropped.append(len(every) - len(stay))
            kept.append(None if body is None else b"\n".join(stay))
        if report:
            return pa.table({"doc_id": docs.column(doc), "n_lines": pa.array(lines, pa.int64()), "n_dropped": pa.array(dropped, pa.int64()), "kept_sha256": pa.array([hashlib.sha256(k or b"").hexdigest() for k in kept], pa.string())})
        docs = docs.drop_columns(["bucket"])
        at = docs.schema.get_field_index(text)
        return docs.set_column(at, docs.schema.field(at), pa.array([None if k is None else k.decode("utf-8", "surrogatepass") for k in kept], docs.schema.field(at).type))

    return run


def _cogrouped(docs: DataFrame, report: bool, least_docs: int) -> DataFrame:
    flat, doc, text = numbered(docs), place(docs, "doc_id"), place(docs, "text")
    total = text_bytes(flat.select(F.col(text).alias("text")))
    buckets, shards = parts(total, BUCKET_BYTES, 8), parts(total, SHARD_BYTES, 16)
    # Places of rows in the input, which a task that runs again repeats, so rows of one id do not pile up in a bucket.
    dealt = flat.withColumn("bucket", F.pmod(F.xxhash64(doc, F.monotonically_increasing_id()), F.lit(buckets)).cast("int"))
    lines = dealt.groupBy("bucket").applyInArrow(_send(shards, doc, text, least_docs), SENT)
    answers = lines.groupBy("shard").applyInArrow(_answer(least_docs), BACK)
    out = dealt.groupBy("bucket").cogroup(answers.groupBy("bucket")).applyInArrow(_drop(report, doc, text), REPORT if report else flat.schema)
    return out if report else out.toDF(*docs.columns)


def dropped_lines(docs: DataFrame, least_docs: int = LEAST_DOCS) -> DataFrame:
    """docs(doc_id, text, ...) -> one row for each row: doc_id, n_lines, n_dropped, kept_sha256.

    Texts are cut at newlines (null or empty: one empty line). A line's key is the line without blanks (space and controls 9 to
    13) at both ends, A-Z lower-cased; keys of at least 40 code points that at least `least_docs` documents hold lose all their
    lines except in the document of the largest id, which keeps all of its own. Rows of one id count as one document, a null id
    as the smallest; other columns are ignored; an empty table gives no rows.
    """
    return _cogrouped(picked(docs, doc_id="long", text="string"), True, least_docs)


def without_repeated_lines(docs: DataFrame, least_docs: int = LEAST_DOCS) -> DataFrame:
    """The rows of docs, all columns, with those lines gone from text (null texts stay null) and n_chars, if there, counted anew."""
    out = _cogrouped(docs, False, least_docs)
    if "n_chars" not in docs.columns:
        return out
    flat, at = numbered(out), place(docs, "n_chars")
    body = F.col(place(docs, "text"))
    return flat.withColumn(at, F.when(body.isNotNull(), F.length(body).cast(docs.schema["n_chars"].dataType))).toDF(*docs.columns)


#: DuckDB; blanks are listed by code.
ORACLE = """
WITH lines AS (
  SELECT doc_id, i, line, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k
  FROM (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS i FROM documents)
), held AS (
  SELECT k, max(doc_id) AS keeper FROM lines WHERE length(k) >= 40 GROUP BY k HAVING count(DISTINCT doc_id) >= 5
), marked AS (
  SELECT l.doc_id, l.i, l.line, (h.k IS NOT NULL AND h.keeper <> l.doc_id) AS gone FROM lines l LEFT JOIN held h ON l.k = h.k
)
SELECT doc_id, count(*) AS n_lines, CAST(sum(CASE WHEN gone THEN 1 ELSE 0 END) AS BIGINT) AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""
