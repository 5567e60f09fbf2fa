"""Personal data: generators of high recall propose overlapping spans, boosted trees choose among them, fixed base rules count.

Base spans are the leftmost, non-overlapping matches of four published formats; they always stay. The generators propose what
those formats miss (addresses with spelled-out signs, phone numbers without a plus, cards cut by other separators, keys and
passwords) together with many look-alikes, several kinds for the same passage. Trees trained on generated contexts use the
format and the surroundings of a proposal. They are calibrated on examples that they have not seen; a kind's threshold is the
least probability at which a third set of examples reaches the precision asked for. A proposal is added when it reaches its
kind's threshold, crosses no base span, and crosses no better proposal that stays.
"""

from __future__ import annotations

import bisect
import hashlib
import random
import re
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from gridjoin.llm._common import picked, slices
from gridjoin.llm.boosting import Boosted

BASE = ("email", "ip", "card", "phone")
KINDS = (*BASE, "secret")  # in the order in which spans are listed
# The base formats.
LOCAL = re.compile(r"[A-Za-z0-9._%+-]")
DOMAIN = re.compile(r"@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"(?<![0-9])[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
DIGIT = re.compile("[0-9]")

# Proposals beyond the base formats.
SPELLED = re.compile(r"[A-Za-z0-9._%+-]{1,64}\s?[\[({]\s?(?:at|AT|@)\s?[\])}]\s?[A-Za-z0-9-]{1,63}(?:\s?(?:\.|[\[({]\s?(?:dot|DOT|\.)\s?[\])}])\s?[A-Za-z0-9-]{1,63}){1,4}")
GROUPED = re.compile(r"(?<![0-9A-Za-z+.])\(?[0-9]{2,5}\)?(?:[\x20./-]{1,2}\(?[0-9]{2,5}\)?){1,5}(?![0-9A-Za-z])")
CUT = re.compile(r"(?<![0-9A-Za-z])[0-9]{4}(?:[./_\xa0:]{1,2}[0-9]{4}){2}[./_\xa0:]{1,2}[0-9]{1,7}(?![0-9A-Za-z])")
QUAD = re.compile(r"(?<![0-9A-Za-z.])[0-9]{1,3}(?:\s?\[?\.\]?\s?[0-9]{1,3}){3}(?![0-9A-Za-z.])")
ASSIGNED = re.compile(r"""(?<=[=:])\s?["']?[^\s"'=:,;<>]{8,200}""")
DENSE = re.compile(r"(?<![0-9A-Za-z_/+-])(?=[A-Za-z_/+-]*[0-9])[0-9A-Za-z_/+-]{16,200}(?![0-9A-Za-z_/+-])")
CUE = {
    "email": re.compile(r"(?i)mail|contact|write|reach|adresse|correo|courriel"),
    "ip": re.compile(r"(?i)\bip\b|host|server|addr|login|connect|client"),
    "card": re.compile(r"(?i)card|visa|credit|karte|carte|tarjeta|payment|account"),
    "phone": re.compile(r"(?i)phone|tel|call|mobile|fax|ring|cell|appel|anruf|llam|number is|reach me"),
    "secret": re.compile(r"(?i)pass(?:word|wd|wort|phrase)|secret|token|api.?key|credential|bearer|auth"),
}
WRONG = re.compile(r"(?i)version|release|isbn|page|chapter|section|order|invoice|date|year|serial|ticket|sha|hash|commit|checksum|https?|www|file|path")
PRECISION, EVEN = 0.97, 0.5  # of added spans of a kind, on examples kept for the thresholds; no threshold is under even odds
REACH = 32  # characters of context on either side


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = d * 2 - 9 * (d > 4)
        total += d
    return total % 10 == 0


def _email(text: str):
    free, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > free and LOCAL.match(text[start - 1]):
            start -= 1
        free_next = at + 1
        if start < at and (m := DOMAIN.match(text, at)):
            yield start, m.end()
            free = free_next = m.end()
        at = text.find("@", free_next)


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """Matches of the base formats by kind, then start; offsets in code points, end exclusive."""
    out = [("email", a, b) for a, b in _email(text)]
    if DIGIT.search(text):
        out += [("ip", *m.span()) for m in IP.finditer(text) if all(len(p.lstrip("0")) < 4 and int(p) < 256 for p in m.group().split("."))]
        for m in CARD.finditer(text):
            digits = m.group().replace(" ", "").replace("-", "")
            if 13 <= len(digits) <= 19 and luhn(digits):
                out.append(("card", *m.span()))
        if "+" in text:
            out += [("phone", *m.span()) for m in PHONE.finditer(text) if 9 <= sum(c.isdigit() for c in m.group()) <= 15]
    return out


def proposals(text: str) -> list[tuple[str, int, int]]:
    """Overlapping spans that may be personal data outside the base formats; a passage may be proposed as several kinds."""
    out = []
    if any(c in text for c in "[({") and ("at" in text or "AT" in text or "@" in text):
        out += [("email", *m.span()) for m in SPELLED.finditer(text)]
    if DIGIT.search(text):
        out += [("ip", *m.span()) for m in QUAD.finditer(text)]
        out += [("card", *m.span()) for m in CUT.finditer(text)]
        for m in GROUPED.finditer(text):
            out += [("phone", *m.span())] + [("card", *m.span())] * (sum(c.isdigit() for c in m.group()) >= 13)
        out += [("secret", *m.span()) for m in DENSE.finditer(text)]
    if "=" in text or ":" in text:
        for m in ASSIGNED.finditer(text):
            start = m.start() + len(m.group()) - len(m.group().lstrip(" \t\n\"'"))
            if m.end() - start >= 8:
                out.append(("secret", start, m.end()))
    return list(dict.fromkeys(out))


def _entropy(span: str) -> float:
    n = np.array([span.count(c) for c in set(span)], float) / max(len(span), 1)
    return float(-(n * np.log2(n)).sum()) if len(span) else 0.0


def features(text: str, kind: str, start: int, end: int) -> list[float]:
    span, before, after = text[start:end], text[max(0, start - REACH) : start], text[end : end + REACH]
    digits = re.sub("[^0-9]", "", span)
    groups = [len(g) for g in re.findall("[0-9]+", span)]
    octets = [int(g[:6]) for g in re.findall("[0-9]+", span)] or [0]
    cues = [float(bool(CUE[k].search(before))) for k in KINDS]
    letters = sum(c.isalpha() for c in span)
    turns = sum(a.isdigit() != b.isdigit() for a, b in zip(span, span[1:]))
    return [
        *(float(kind == k) for k in KINDS), len(span), len(digits), len(groups), max(groups, default=0), min(groups, default=0), float(groups[-1:] == [4]), float(bool(digits) and luhn(digits)), float(max(octets)), float("(" in span), float("-" in span), float("." in span),
        float("/" in span), float("[" in span or "{" in span), float(bool(re.search(r"(?i)dot|\.", span))), *cues, float(bool(WRONG.search(before))), float(before[-1:].isspace() or not before), float(after[:1].isspace() or not after), float(sum(c.isdigit() for c in before[-8:] + after[:8])), float(digits[:2] in ("19", "20")),
        _entropy(span), letters / max(len(span), 1), turns / max(len(span), 1), float(all(c in "0123456789abcdef" for c in span)), float(span.upper() == span and letters > 0), float(span.startswith("AKIA")), float(before.rstrip("\"' ")[-1:] in ("=", ":")), float(" " in span), float(bool(re.search(r"(?i)[\[({]\s?dot", span))), float(re.split(r"[.\s\])}]", span)[-1].islower()),
    ]


def _example(r: random.Random) -> tuple[str, str, int, int, bool]:
    """A made-up context, the span in it, and whether that is personal data."""
    word = lambda low=2, high=9: "".join(r.choice("abcdefghilmnoprstuéüñ") for _ in range(r.randint(low, high)))
    pick = lambda letters, n: "".join(r.choice(letters) for _ in range(n))
    number = lambda n: pick("0123456789", n)
    kind, good = r.choice(KINDS), r.random() < 0.5
    cue = {"email": ["mail", "contact", "write to"], "ip": ["ip", "server", "host"], "card": ["card", "credit card", "visa"], "phone": ["phone", "tel", "call", "mobile", "my number is", "reach me at"], "secret": ["password", "token", "secret", "api key", "passwd"]}[kind]
    lead = r.choice(cue) if r.random() < (0.7 if good else 0.1) else r.choice(["version", "order", "page", "isbn", "serial", "commit", "sha256", "file"]) if not good and r.random() < 0.5 else word()
    sign, quote = r.choice(["", ":", " is"]), ""
    if kind == "email":
        at, dot = r.choice(["[at]", "(at)", " [at] ", " (at) ", "{at}"]), r.choice(["[dot]", "(dot)", " [dot] ", "."])
        span = f"{word()}{r.choice(['.', '_', ''])}{number(r.randint(0, 2))}{at}{word()}{dot}{r.choice(['com', 'org', 'net', 'de', 'fr', 'es'])}"
        if not good:
            span = f"{word()} (at) {word()}.{word().capitalize()}"
    elif kind == "ip":
        listed = not good and r.random() < 0.5  # numbers of a list
        span = (r.choice(["[.]", " . ", "[.] "]) if good else ". " if listed else ".").join(str(r.randint(1, 255) if good or listed else r.choice([r.randint(0, 12), r.randint(256, 999)])) for _ in range(4))
    elif kind == "card":
        body = r.choice("3456") + number(14)
        digits = body + next(d for d in "0123456789" if luhn(body + d) == good)
        span = r.choice("._/:").join(digits[i : i + 4] for i in range(0, 16, 4))
    elif kind == "secret":
        if good:
            form = r.randrange(5)
            if form == 0:
                span = "AKIA" + pick("ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", 16)
                lead, sign = (lead, sign) if r.random() < 0.3 else (word(), "")
            elif form == 1:
                span = pick("0123456789abcdef", r.randint(16, 64))
                lead, sign = r.choice(cue), r.choice(["=", " = ", ": ", " "])
            elif form == 2:
                span = pick("abcdefghijkmnpqrstuvwxyzABCDEFGHJKLMNPQRSTUVWXYZ23456789", r.randint(20, 48))
            else:
                span = pick("abcdefghijkmnpqrstuvwxyzABCDEFGHJKLMNPQRSTUVWXYZ23456789!#%*", r.randint(8, 24))
                lead, sign = r.choice(cue), r.choice(["=", " = ", ": "])
            quote = r.choice(["", "", '"'])
        else:
            span = r.choice([word(8, 24), number(r.randint(16, 20)), f"{word(6, 12)}-{word(6, 12)}-{number(2)}", f"{word()}/{word()}/{word()}{number(2)}.{word(2, 4)}", pick("0123456789abcdef", r.choice([32, 40, 64])), f"{word()}.{word()}", f"{word(9, 20)}_{number(3)}"])
            if all(c in "0123456789abcdef" for c in span):  # checksums look like keys
                lead, sign = r.choice(["commit", "sha256", "checksum", "hash"]), r.choice([" ", ": ", "="])
            elif r.random() < 0.4:
                sign = r.choice([":", "=", ": "])
    elif good:
        span = r.choice([f"({number(3)}) {number(3)}-{number(4)}", f"{number(3)}-{number(3)}-{number(4)}", f"0{number(2)} {number(2)} {number(2)} {number(2)} {number(2)}", f"0{number(3)}/{number(5)}", f"{number(3)}.{number(3)}.{number(4)}"])
    else:
        quad = ".".join(str(r.randint(1, 255)) for _ in range(4))
        span = r.choice([f"{r.randint(1900, 2099)}-{r.randint(10, 12)}-{r.randint(10, 28)}", f"{number(4)} {number(4)} {number(4)} {number(4)}", f"{number(2)}.{number(2)}", f"{number(3)}-{number(2)}-{number(4)}", f"{number(3)} {number(3)}", f"{number(2)}/{number(2)}/{number(4)}", quad, quad, f"{number(2)}:{number(2)}"])
    before = " ".join([word() for _ in range(r.randint(0, 3))] + [lead + sign]) + ("" if sign.strip() in ("=", ":") and r.random() < 0.5 else " ") + quote
    return before + span + quote + r.choice([" ", ". ", ", "]) + word(), kind, len(before), len(before) + len(span), good


class Judge:
    """Calibrated trees and, for each kind, the threshold at which held-out examples reach PRECISION."""

    def __init__(self, examples: int = 8000, seed: int = 11, precision: float = PRECISION):
        r = random.Random(seed)
        rows = [_example(r) for _ in range(examples)]
        x, y = np.array([features(t, k, a, b) for t, k, a, b, _ in rows]), np.array([g for *_, g in rows])
        kind = np.array([KINDS.index(k) for _, k, *_ in rows])
        learn = np.arange(examples) % 3 != 2
        self.trees = Boosted().fit(x[learn], y[learn])
        p = self.trees.probability(x[~learn])
        self.threshold = {k: self._least(p[kind[~learn] == i], y[~learn][kind[~learn] == i], precision) for i, k in enumerate(KINDS)}

    @staticmethod
    def _least(p: np.ndarray, y: np.ndarray, precision: float) -> float:
        """The least probability from which on the share of positives is at least `precision`; beyond reach if there is none."""
        order = np.argsort(-p, kind="stable")
        good = np.cumsum(y[order]) >= precision * np.arange(1, len(y) + 1)
        last = np.flatnonzero(good & (np.append(p[order][1:], -1) < p[order]))
        return max(EVEN, float(p[order][last[-1]])) if len(last) else 2.0

    def probability(self, x: np.ndarray) -> np.ndarray:
        return self.trees.probability(x)


@lru_cache
def trained(examples: int = 8000, seed: int = 11) -> Judge:
    """Fitted on `examples` made-up contexts; the same on every executor."""
    return Judge(examples, seed)


def joined(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in sorted(spans, key=lambda s: (KINDS.index(s[0]), s[1], s[2])))


def find(texts: list[str | None], model: Judge | None = None) -> list[tuple[list, list]]:
    """For each text its base spans and the spans that the model adds."""
    out, asked, rows = [], [], []
    for i, text in enumerate(texts):
        text = text or ""
        base = base_spans(text)
        out.append((base, []))
        taken = np.array(sorted((a, b) for _, a, b in base), np.int64).reshape(-1, 2)
        ends = np.maximum.accumulate(taken[:, 1]) if len(taken) else taken[:, 1]
        for kind, a, b in proposals(text):
            k = np.searchsorted(taken[:, 0], b, side="left")
            if k == 0 or ends[k - 1] <= a:
                asked.append((i, kind, a, b))
                rows.append(features(text, kind, a, b))
    if rows:
        judge = model or trained()
        score = judge.probability(np.array(rows))
        standing: dict[int, list] = {}
        for p, (i, kind, a, b) in sorted(zip(score.tolist(), asked), key=lambda x: (-x[0], x[1])):
            if p >= judge.threshold[kind]:
                standing.setdefault(i, []).append((kind, a, b))
        for i, ranked in standing.items():
            out[i][1].extend(_apart(ranked))
    return out


def _apart(ranked: list[tuple[str, int, int]]) -> list[tuple[str, int, int]]:
    """Spans, best first, that cross no better one that stays; in order of place.

    Spans are dealt to groups between which none crosses, so the sorted lists of those that stay are short in long texts too.
    """
    order = sorted(range(len(ranked)), key=lambda j: ranked[j][1:])
    groups, free = [], -1
    for j in order:
        if ranked[j][1] >= free:
            groups.append([])
        groups[-1].append(j)
        free = max(free, ranked[j][2])
    out = []
    for group in groups:
        kept: list[tuple[int, int, str]] = []
        for j in sorted(group):
            kind, a, b = ranked[j]
            k = bisect.bisect_left(kept, (a,))
            if (k == 0 or kept[k - 1][1] <= a) and (k == len(kept) or kept[k][0] >= b):
                kept.insert(k, (a, b, kind))
        out += [(kind, a, b) for a, b, kind in kept]
    return out


SCHEMA = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_added long, n_secret long, n_spans long"


def _rows(redact: bool):
    def run(batches):
        names = [x.split()[0] for x in SCHEMA.split(", ")] + ["redacted"] * redact
        for batch in (part for whole in batches for part in slices(whole, size=4 << 20)):
            texts = batch.column("text").to_pylist()
            rows = []
            for text, (base, added) in zip(texts, find(texts)):
                counts = [sum(k == kind for k, _, _ in base) for kind in BASE]
                row = (*counts, hashlib.sha256(joined(base).encode()).hexdigest(), joined(base + added), len(added), sum(k == "secret" for k, _, _ in added), len(base) + len(added))
                rows.append(row + (redacted(text, base + added),) * redact)
            kinds = [pa.int64()] * 4 + [pa.string(), pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.string()]
            columns = list(zip(*rows)) if rows else [()] * (len(names) - 1)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(c, k) for c, k in zip(columns, kinds))], names)

    return run


def redacted(text: str | None, spans: list[tuple[str, int, int]]) -> str | None:
    """Text with each span (crossing spans as one) replaced by its kind in angle brackets."""
    if text is None:
        return None
    out, at = [], 0
    for kind, a, b in sorted(spans, key=lambda s: (s[1], -s[2])):
        if a >= at:
            out += [text[at:a], f"<{kind}>"]
        at = max(at, b)
    return "".join([*out, text[at:]])


def personal_data(docs: DataFrame, redact: bool = True) -> DataFrame:
    """docs(doc_id, text, ...) -> one row for each row: counts of base spans by kind, checksum of the base spans, all spans,
    and how many the trees added, are secrets, and stand in all.

    redact adds the text with all spans replaced. Null texts count as empty (their redacted text stays null); null and
    repeated ids stay; other columns are ignored; an empty table gives no rows. Every text is worked on alone and whole.
    """
    return picked(docs, doc_id="long", text="string").mapInArrow(_rows(redact), SCHEMA + (", redacted string" if redact else ""))
