"""Personal data: patterns propose spans, checksums confirm them, context words adjust the score.

The base kinds (email, ip, card, phone) follow fixed patterns and stay whatever their score. Further kinds are added
when their score reaches the threshold and they overlap no span before them: bank account numbers confirmed by mod-97,
shorter card numbers confirmed by Luhn, national numbers and dates of birth that need a context word, and secrets
(private keys, access keys and signed tokens by their form, values given to a password or the like, long random words
beside a context word). A word that speaks for the kind raises the score, one that speaks against it (an order number,
an example) lowers it. All scans are linear in the text, and spans are compared in one sweep for each kind.

Defined cases: null and empty texts have no spans; repeated rows are scanned one by one; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from itertools import groupby
from operator import itemgetter

import pyarrow as pa
from pyspark.sql import DataFrame

from . import common

Span = tuple[str, int, int]

BASE_KINDS = ("email", "ip", "card", "phone")
EXTRA_KINDS = ("iban", "shortcard", "national", "birthdate", "privatekey", "accesskey", "signedtoken", "secret", "random")
#: Characters of an email's local part; the part after the sign.
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++")
# A match that fails at the start of a run of digits fails inside it as well, so only starts are tried.
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_DIGITS = re.compile(r"[0-9](?:[ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_IBAN = re.compile(r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]){11,30}(?![A-Za-z0-9])")
_NATIONAL = re.compile(r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])")
_DATE = re.compile(r"(?<![0-9./-])(?:(?:19|20)[0-9]{2}([./-])[01]?[0-9]\1[0-3]?[0-9]|[0-3]?[0-9]([./-])[0-3]?[0-9]\2(?:19|20)[0-9]{2})(?![0-9./-]?[0-9])")
_KEY_EDGE = re.compile(r"-----(BEGIN|END) [A-Z ]{0,40}PRIVATE KEY-----")
_ACCESS = re.compile(r"(?<![A-Za-z0-9])(?:(?:AKIA|ASIA)[A-Z0-9]{16}|gh[pousr]_[A-Za-z0-9]{36}|sk_(?:live|test)_[A-Za-z0-9]{16,64})(?![A-Za-z0-9])")
_SIGNED = re.compile(r"(?<![A-Za-z0-9_-])eyJ[A-Za-z0-9_-]{8,}+\.[A-Za-z0-9_-]{8,}+\.[A-Za-z0-9_-]{8,}+")
_GIVEN = re.compile(
    r"(?i)(?<![a-z])(?:password|passwd|passphrase|pwd|secret|token|credential|api[ _-]?key|access[ _-]?key|secret[ _-]?key|passwort|kennwort|contraseña|mot de passe)"
    r"[\"']?[ \t]{0,4}(=>?|:)[ \t]{0,4}([\"']?)([^\s\"',;<>]{6,128})"
)
#: One of these is in each name that a secret is given to.
_GIVEN_WORDS = ("passw", "passphrase", "pwd", "secret", "token", "credential", "api", "access", "kennwort", "contraseña", "mot de passe")
_LONG = re.compile(r"(?<![A-Za-z0-9+/_=-])[A-Za-z0-9+/_-]{24,128}={0,2}(?![A-Za-z0-9+/_=-])")
#: Words that make a kind likelier, or less likely, when they stand within WINDOW code points before or after.
CONTEXT = {
    "iban": ("iban", "account", "bank", "konto", "cuenta", "compte"),
    "shortcard": ("card", "visa", "amex", "credit", "karte", "tarjeta", "carte"),
    "national": ("ssn", "social security", "national", "insurance", "ausweis", "seguridad"),
    "birthdate": ("born", "birth", "dob", "geboren", "geburt", "nacid", "nacimiento", "née", "naissance"),
    "random": ("key", "token", "secret", "auth", "credential", "password", "bearer"),
}
AGAINST = ("example", "sample", "dummy", "placeholder", "order", "invoice", "tracking", "isbn", "serial", "version", "checksum", "commit", "sha256", "sha1", "md5")
SCORE = {"iban": 0.8, "shortcard": 0.4, "national": 0.3, "birthdate": 0.3, "privatekey": 1.0, "accesskey": 0.9, "signedtoken": 0.8, "secret": 0.4, "random": 0.4}
BONUS, THRESHOLD, WINDOW = 0.3, 0.6, 40


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if k % 2:
            d = 2 * d - 9 * (d > 4)
        total += d
    return total % 10 == 0


def mod97(iban: str) -> bool:
    moved = iban[4:] + iban[:4]
    return int("".join(str(int(c, 36)) for c in moved)) % 97 == 1


def emails(text: str) -> Iterator[Span]:
    """Each match has one @, so the signs are visited in order and the local part is read backwards."""
    free, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > free and text[start - 1] in _LOCAL:
            start -= 1
        if start < at and (m := _DOMAIN.match(text, at + 1)):
            yield "email", start, m.end()
            free = m.end()
        at = text.find("@", max(at + 1, free))


def base_spans(text: str) -> list[Span]:
    out = list(emails(text)) if "@" in text else []
    for m in _IP.finditer(text):
        if all(len(p) < 4 or int(p[-400:]) <= 255 and not p[:-400].strip("0") for p in m[0].split(".")) and all(int(p[-400:]) <= 255 for p in m[0].split(".")):
            out.append(("ip", m.start(), m.end()))
    for m in _DIGITS.finditer(text):
        if m.end() - m.start() >= 16 and 16 <= len(d := m[0].replace(" ", "").replace("-", "")) <= 19 and luhn(d):
            out.append(("card", m.start(), m.end()))
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 8 <= sum(c.isdigit() for c in m[0]) <= 15:
                out.append(("phone", m.start(), m.end()))
    return out


def score(text: str, kind: str, start: int, end: int, base: float | None = None) -> float:
    """The kind's own score, or ``base``, adjusted by the words around the span."""
    near = f"{text[max(0, start - WINDOW) : start]} {text[end : end + WINDOW]}".lower()
    out = SCORE[kind] if base is None else base
    return out + BONUS * any(w in near for w in CONTEXT.get(kind, ())) - BONUS * any(w in near for w in AGAINST)


def _mixed(word: str) -> bool:
    """Digits and letters, spread as in random words: not many of one character."""
    return any(c.isdigit() for c in word) and any(c.isalpha() for c in word) and len(set(word)) >= min(8, 2 * len(word) // 3)


def _ibans(text: str) -> Iterator[Span]:
    """The longest part of a run of groups that the checksum confirms; a run may go on into other words."""
    for m in _IBAN.finditer(text):
        end = m.end()
        while end > m.start():
            plain = text[m.start() : end].replace(" ", "")
            if len(plain) < 15:
                break
            if len(plain) <= 34 and mod97(plain):
                yield "iban", m.start(), end
                break
            end = text.rfind(" ", m.start(), end)


def _private_keys(text: str) -> Iterator[Span]:
    """From a beginning to the next end, or the line of a beginning without one."""
    start = None
    for m in _KEY_EDGE.finditer(text):
        if m[1] == "BEGIN":
            if start is not None:
                yield "privatekey", *start
            start = m.span()
        elif start is not None:
            yield "privatekey", start[0], m.end()
            start = None
    if start is not None:
        yield "privatekey", *start


def proposals(text: str) -> Iterator[Span]:
    """Spans of the further kinds whose form, checksum and score hold, kind by kind in rising order."""
    for kind, a, b in _ibans(text):
        if score(text, kind, a, b) >= THRESHOLD:
            yield kind, a, b
    lowered = text.lower()
    # A kind whose own score is under the threshold needs a word of its context somewhere.
    able = {kind for kind, words in CONTEXT.items() if SCORE[kind] >= THRESHOLD or any(w in lowered for w in words)}
    for m in _DIGITS.finditer(text) if "shortcard" in able else ():
        if m.end() - m.start() >= 13 and 13 <= len(d := m[0].replace(" ", "").replace("-", "")) <= 15 and luhn(d) and score(text, "shortcard", *m.span()) >= THRESHOLD:
            yield "shortcard", *m.span()
    for kind, pattern in (("national", _NATIONAL), ("birthdate", _DATE)):
        for m in pattern.finditer(text) if kind in able else ():
            if score(text, kind, *m.span()) >= THRESHOLD:
                yield kind, *m.span()
    if "-----BEGIN" in text:
        yield from _private_keys(text)
    for kind, pattern, starts in (("accesskey", _ACCESS, ("AKIA", "ASIA", "ghp_", "gho_", "ghu_", "ghs_", "ghr_", "sk_")), ("signedtoken", _SIGNED, ("eyJ",))):
        for m in pattern.finditer(text) if any(s in text for s in starts) else ():
            if score(text, kind, *m.span()) >= THRESHOLD:
                yield kind, *m.span()
    for m in _GIVEN.finditer(text) if any(w in lowered for w in _GIVEN_WORDS) else ():
        # What is given in quotes or right after the sign, and what looks random, is more than a word of prose.
        base = SCORE["secret"] + 0.2 * bool(m[2] or m[1] == "=" and m.start(3) == m.end(1)) + 0.3 * _mixed(m[3])
        if score(text, "secret", *m.span(3), base) >= THRESHOLD:
            yield "secret", *m.span(3)
    for m in _LONG.finditer(text) if "random" in able else ():
        if _mixed(m[0]) and score(text, "random", *m.span()) >= THRESHOLD:
            yield "random", *m.span()


def extra_spans(text: str, base: list[Span]) -> list[Span]:
    """Spans of the further kinds that overlap no base span and none of a kind before theirs."""
    out: list[Span] = []
    taken = sorted((a, b) for _, a, b in base)
    for _, own in groupby(proposals(text), key=itemgetter(0)):
        free, reach, at = [], -1, 0
        for kind, a, b in own:
            while at < len(taken) and taken[at][0] < b:
                reach = max(reach, taken[at][1])
                at += 1
            if a >= reach:
                free.append((kind, a, b))
                reach = b
        if free:
            out += free
            taken = sorted([*taken, *((a, b) for _, a, b in free)])
    return out


def redact(text: str | None) -> str | None:
    """The text with each span, overlapping ones together, replaced by the kind in brackets."""
    if not text:
        return text
    base = base_spans(text)
    spans = sorted((a, -b, kind) for kind, a, b in [*base, *extra_spans(text, base)])
    out, at = [], 0
    for a, minus_b, kind in spans:
        if a >= at:
            out += [text[at:a], f"[{kind.upper()}]"]
        at = max(at, -minus_b)
    return "".join([*out, text[at:]])


def _joined(spans: list[Span]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def find(docs: DataFrame) -> DataFrame:
    """doc_id, counts of the base kinds, base_sha256, spans (all, as text), n_spans for each document row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.slices(batches, "text"):
            rows = []
            for text in batch.column(1).to_pylist():
                base = base_spans(text) if text else []
                joined = _joined(base)
                extra = extra_spans(text, base) if text else []
                spans = ",".join(filter(None, (joined, _joined(extra))))
                rows.append((*(sum(s[0] == k for s in base) for k in BASE_KINDS), hashlib.sha256(joined.encode()).hexdigest(), spans, len(base) + len(extra)))
            cols = list(zip(*rows))
            kinds = [*(pa.int64() for _ in BASE_KINDS), pa.string(), pa.string(), pa.int64()]
            yield pa.record_batch([batch.column(0), *(pa.array(c, kind) for c, kind in zip(cols, kinds))], ["doc_id", *(f"n_{k}" for k in BASE_KINDS), "base_sha256", "spans", "n_spans"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_spans long")


def redacted(docs: DataFrame) -> DataFrame:
    """The documents with personal data replaced in ``text``, and ``n_chars`` (if there) of the new text."""
    names = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.slices(batches, "text"):
            at = batch.schema.get_field_index("text")
            texts = [redact(t) for t in batch.column(at).to_pylist()]
            cols = batch.columns
            cols[at] = pa.array(texts, pa.string())
            if "n_chars" in names:
                k = batch.schema.get_field_index("n_chars")
                cols[k] = pa.array([n if t is None else len(t) for t, n in zip(texts, batch.column(k).to_pylist())], batch.schema.field(k).type)
            yield pa.record_batch(cols, names)

    return docs.mapInArrow(run, docs.schema)


def op9_pii(spark, sf_dir: str) -> DataFrame:
    return find(common.table(spark, sf_dir, "documents"))


QUERIES = {"op9_pii": op9_pii}
ORACLES: dict[str, str] = {}
