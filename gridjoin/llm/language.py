"""Language identification by a bidirectional gated recurrent network over bytes.

The network reads windows of a text's UTF-8 bytes (A-Z lower-cased) in both directions, gives every byte a distribution over
languages, and a document's probabilities are the mean over all its bytes. It is trained here in numpy by backpropagation
through time on windows cut from a bounded sample of labelled texts; gates use the rational sigmoid (1 + x / (1 + |x|)) / 2
and the candidate state x / (1 + |x|), which cost a fraction of exponentials.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridjoin.llm._common import picked, slices, thinned

SAMPLE = 2000  # labelled texts that the network learns from, at most
PIECES, PIECE = 12, 160  # pieces of each, and characters of a piece: drawn over the whole text, or all of it if it is short
UNITS, WINDOW, TRAIN_WINDOW, STEPS, BATCH = 8, 128, 80, 360, 160
BLOCK = 4096  # windows worked on at once
LETTER = regex.compile(r"\p{L}")
FOLD = np.arange(256, dtype=np.uint8)
FOLD[65:91] += 32
SCHEMA = "doc_id long, held_out boolean, lang_pred string, score double"


@dataclass
class Network:
    """Weights with a leading axis for the direction: byte table (2, 256, 3U), state (2, U, 3U), output (2, U, C), bias (C)."""

    table: np.ndarray
    state: np.ndarray
    out: np.ndarray
    bias: np.ndarray
    langs: list[str]


def _soft(x: np.ndarray) -> np.ndarray:
    return x / (1 + np.abs(x))


def _step(xs: np.ndarray, h: np.ndarray, state: np.ndarray, u: int):
    """One step of both directions: update gate, reset gate, candidate; returns what the backward pass needs too."""
    hu = h @ state
    ga = xs[..., : 2 * u] + hu[..., : 2 * u]
    gate = 0.5 + 0.5 * _soft(ga)
    na = xs[..., 2 * u :] + gate[..., u:] * hu[..., 2 * u :]
    n = _soft(na)
    z = gate[..., :u]
    return n + z * (h - n), ga, gate, na, n, hu


def _train_step(net: Network, bytes_: np.ndarray, labels: np.ndarray) -> tuple[float, list[np.ndarray]]:
    """Loss and gradients for windows bytes_ (T, B) of languages labels (B): every byte is to be labelled."""
    t_max, b = bytes_.shape
    u = net.state.shape[1]
    both = np.stack([bytes_, bytes_[::-1]], 1)
    h, kept, hs = np.zeros((2, b, u), np.float32), [], []
    for t in range(t_max):
        xs = np.stack([net.table[0][both[t, 0]], net.table[1][both[t, 1]]])
        new, ga, gate, na, n, hu = _step(xs, h, net.state, u)
        kept.append((h, ga, gate, na, n, hu))
        h = new
        hs.append(h)
    hs = np.stack(hs)
    front, back = hs[:, 0], hs[::-1, 1]
    logits = front @ net.out[0] + back @ net.out[1] + net.bias
    logits -= logits.max(-1, keepdims=True)
    p = np.exp(logits)
    p /= p.sum(-1, keepdims=True)
    loss = float(-np.log(p[:, np.arange(b), labels] + 1e-9).mean())
    d = p
    d[:, np.arange(b), labels] -= 1
    d /= t_max * b
    g_out = np.stack([np.einsum("tbu,tbc->uc", front, d), np.einsum("tbu,tbc->uc", back, d)])
    g_bias = d.sum((0, 1))
    d_front, d_back = d @ net.out[0].T, (d @ net.out[1].T)[::-1]
    g_table, g_state = np.zeros_like(net.table), np.zeros_like(net.state)
    dh = np.zeros((2, b, u), np.float32)
    for t in range(t_max - 1, -1, -1):
        h, ga, gate, na, n, hu = kept[t]
        dh = dh + np.stack([d_front[t], d_back[t]])
        z, r = gate[..., :u], gate[..., u:]
        dn = dh * (1 - z) / (1 + np.abs(na)) ** 2
        dgate = np.concatenate([dh * (h - n), dn * hu[..., 2 * u :]], -1)
        da = np.concatenate([dgate * 0.5 / (1 + np.abs(ga)) ** 2, dn], -1)
        dhu = np.concatenate([da[..., : 2 * u], dn * r], -1)
        for k in (0, 1):
            np.add.at(g_table[k], both[t, k], da[k])
        g_state += h.transpose(0, 2, 1) @ dhu
        dh = dh * z + dhu @ net.state.transpose(0, 2, 1)
    return loss, [g_table, g_state, g_out, g_bias]


def train(samples: list[tuple[str, str]], seed: int = 5) -> Network | None:
    """A network for the languages of (text, language) samples, windows drawn evenly from each; None without samples."""
    langs = sorted({lang for text, lang in samples if text})
    if not langs:
        return None
    rng = np.random.default_rng(seed)
    pools = []
    for lang in langs:
        raw = b" ".join(t.encode("utf-8", "surrogatepass") for t, x in samples if x == lang and t)
        pools.append(FOLD[np.frombuffer((raw + b" " * TRAIN_WINDOW), np.uint8)])
    u, c = UNITS, len(langs)
    net = Network((rng.standard_normal((2, 256, 3 * u)) * 0.5).astype(np.float32), (rng.standard_normal((2, u, 3 * u)) * 0.4).astype(np.float32), (rng.standard_normal((2, u, c)) * 0.4).astype(np.float32), np.zeros(c, np.float32), langs)
    weights = [net.table, net.state, net.out, net.bias]
    first, second = [np.zeros_like(w) for w in weights], [np.zeros_like(w) for w in weights]
    for step in range(1, STEPS + 1):
        labels = np.arange(BATCH) % c
        at = [int(rng.integers(0, len(pools[k]) - TRAIN_WINDOW + 1)) for k in labels]
        windows = np.stack([pools[k][a : a + TRAIN_WINDOW] for k, a in zip(labels, at)], 1)
        _, grads = _train_step(net, windows, labels)
        rate = 0.02 * (1 - step / (STEPS + 1)) + 1e-4
        for w, g, m, v in zip(weights, grads, first, second):
            m += 0.1 * (g - m)
            v += 0.01 * (g * g - v)
            w -= rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-8)
    return net


def _direction(net: Network, k: int, windows: np.ndarray) -> np.ndarray:
    """States after each byte of windows (T, B), in order of the text."""
    t_max, b = windows.shape
    u = net.state.shape[1]
    h, out = np.zeros((b, u), np.float32), np.empty((t_max, b, u), np.float32)
    table, state = net.table[k], net.state[k]
    gate, new = np.empty((b, 2 * u), np.float32), np.empty((b, u), np.float32)
    for t in range(t_max) if k == 0 else range(t_max - 1, -1, -1):
        xs = table.take(windows[t], 0)
        hu = h @ state
        ga = xs[:, : 2 * u] + hu[:, : 2 * u]
        np.abs(ga, out=gate)
        gate += 1
        np.divide(ga, gate, out=gate)
        gate *= 0.5
        gate += 0.5
        na = hu[:, 2 * u :]
        na *= gate[:, u:]
        na += xs[:, 2 * u :]
        np.abs(na, out=new)
        new += 1
        np.divide(na, new, out=new)
        h = (h - new) * gate[:, :u] + new
        out[t] = h
    return out


def label_bytes(net: Network, windows: np.ndarray) -> np.ndarray:
    """Distribution over languages at every byte of windows (T, B)."""
    p = _direction(net, 0, windows) @ net.out[0]
    p += _direction(net, 1, windows) @ net.out[1]
    p += net.bias
    np.exp(p, out=p)
    p /= p.sum(-1, keepdims=True)
    return p


def document_probabilities(net: Network, texts: list[str | None]) -> np.ndarray:
    """Mean distribution over the bytes of each text; zeros for empty ones."""
    raw = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
    sizes = np.array([len(r) for r in raw], np.int64)
    n_windows = -(-sizes // WINDOW)
    total = np.zeros((len(raw), len(net.langs)))
    owner = np.repeat(np.arange(len(raw)), n_windows)
    padded = np.zeros(int(n_windows.sum()) * WINDOW, np.uint8)
    at = 0
    for r, n in zip(raw, n_windows.tolist()):
        padded[at : at + len(r)] = np.frombuffer(r, np.uint8)
        at += n * WINDOW
    grid = FOLD[padded].reshape(-1, WINDOW)
    full = np.full(len(grid), WINDOW, np.int64)
    full[np.cumsum(n_windows)[n_windows > 0] - 1] = (sizes - (n_windows - 1) * WINDOW)[n_windows > 0]
    for a in range(0, len(grid), BLOCK):
        part = np.ascontiguousarray(grid[a : a + BLOCK].T)
        p = label_bytes(net, part)
        length = full[a : a + BLOCK]
        if (length < WINDOW).any():
            p *= (np.arange(WINDOW)[:, None] < length[None, :])[:, :, None]
        np.add.at(total, owner[a : a + BLOCK], p.sum(0, dtype=np.float64))
    return total / np.maximum(sizes, 1)[:, None]


def _predict(net: Network | None):
    def run(batches):
        for batch in batches:
            for part in slices(batch, size=4 << 20):
                texts = part.column("text").to_pylist()
                known = np.array([bool(t and LETTER.search(t)) for t in texts], bool)
                lang, score = ["und"] * len(texts), np.zeros(len(texts))
                if net is not None and known.any():
                    p = document_probabilities(net, [t if k else None for t, k in zip(texts, known)])
                    best = p.argmax(1)
                    lang = [net.langs[b] if k else "und" for b, k in zip(best.tolist(), known)]
                    score = np.clip(np.where(known, p.max(1), 0.0), 0, 1)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("held_out"), pa.array(lang, pa.string()), pa.array(score)], ["doc_id", "held_out", "lang_pred", "score"])

    return run


def labelled_sample(docs: DataFrame, limit: int = SAMPLE) -> list[tuple[str, str]]:
    """(text, lang) of at most `limit` rows that are not held out, dealt by a hash of id and text.

    A long text is read at PIECES places spread over its whole length, so every part of it can be learned from and the driver
    receives a bounded number of characters.
    """
    deal = F.xxhash64("doc_id", "text", F.lit(3))
    some = thinned(docs.where("lang is not null and text is not null and not held_out"), deal, limit)
    length = F.length("text")
    span = ((length - PIECE) / PIECES).cast("long")  # a piece begins somewhere in each of PIECES equal parts
    cuts = F.transform(F.sequence(F.lit(0), F.lit(PIECES - 1)), lambda i: F.substring("text", (1 + i * span + F.pmod(F.xxhash64("deal", i), F.greatest(span, F.lit(1)))).cast("int"), F.lit(PIECE)))
    chosen = some.select("text", "lang", deal.alias("deal")).orderBy("deal", F.xxhash64("text"), "lang").limit(limit)
    rows = chosen.select(F.when(length <= PIECES * PIECE, F.col("text")).otherwise(F.concat_ws(" ", cuts)).alias("text"), "lang").collect()
    return [(r.text, r.lang) for r in rows]


def predicted_languages(docs: DataFrame, limit: int = SAMPLE) -> DataFrame:
    """docs(doc_id, text, lang, ...) -> one row for each row: doc_id, held_out, lang_pred, score (0 to 1).

    held_out rows (crc32 of the id as text leaves 2 modulo 4; a null id counts as empty text) are never learned from. Texts
    that are null, empty or without any letter get `und` with score 0, as do all texts if no labelled row exists. Whole texts
    are labelled, byte by byte; repeated rows stay, ties go to the first language in alphabetical order; other columns are
    ignored; an empty table gives no rows. At most `limit` labelled rows are learned from (documented bound).
    """
    rest = F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % 4
    docs = picked(docs, doc_id="long", text="string", lang="string").withColumn("held_out", rest == 2)
    net = train(labelled_sample(docs, limit))
    return docs.select("doc_id", "text", "held_out").mapInArrow(_predict(net), SCHEMA)
