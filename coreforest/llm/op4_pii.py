"""Personal data by anchor expansion.

An Aho-Corasick automaton runs once over the whole text and reports anchors: at-signs, scheme marks, plus signs, digits and
identifier cues.  A small deterministic parser expands each anchor to its boundaries and validates what it found; text
between anchors is never looked at again.

Base kinds (leftmost, non-overlapping per kind, a match that fails validation is dropped and not retried):
email, ip (parts at most 255), card (13 to 19 digits passing Luhn), phone (9 to 15 digits).
Added kinds: login (a URL that carries user information), iban (mod 97), account (digits after an account cue),
address (house number and name before a street word), secret (a long value assigned to a credential word).

Spans are code points, end exclusive.  A null text is empty; an empty text has no spans; other columns are untouched;
repeated rows are handled each for itself; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

BASE = ("email", "ip", "card", "phone")
ADDED = ("login", "iban", "account", "address", "secret")
KINDS = BASE + ADDED
#: Cue words (fixed values); each is looked for in lower case, capitalised and in capitals.
ACCOUNT_CUES = ("account", "acct", "konto", "compte", "cuenta", "passport", "ssn")
SECRET_CUES = ("token", "password", "secret", "api_key", "apikey")
STREET_CUES = ("street", "avenue", "road", "boulevard", "lane", "drive")
#: The local parsers' patterns (fixed values).
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
RUN = re.compile(r"[0-9]+")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
LOGIN = re.compile(r"[A-Za-z0-9._~%!$&'*+,;=-]+:[^\s/@]+@[A-Za-z0-9.-]+")
IBAN = re.compile(r"[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){2,7}(?:\x20?[A-Z0-9]{1,3})?")
ACCOUNT = re.compile(r"(?:\s(?:no|nr|number|num)\b\.?)?\s?[:#=]\s?([0-9][0-9-]{4,20}[0-9])(?![0-9])", re.I)
SECRET = re.compile(r"""["']?\s?[=:]\s?["']?([A-Za-z0-9_+/=-]{16,})""")
HOUSE = re.compile(r"(?<![0-9.])[0-9]{1,5}[A-Za-z]?(?: [A-Z][A-Za-z'.-]*){1,4} $")


def luhn(digits: str) -> bool:
    total = 0
    for k, d in enumerate(reversed(digits)):
        n = int(d) * (1 + k % 2)
        total += n - 9 * (n > 9)
    return total % 10 == 0


def iban_ok(code: str) -> bool:
    code = code.replace(" ", "")
    return 15 <= len(code) <= 34 and int("".join(str(int(c, 36)) for c in code[4:] + code[:4])) % 97 == 1


def automaton():
    import ahocorasick

    out = ahocorasick.Automaton()
    for c in "0123456789":
        out.add_word(c, ("digit", 1))
    for word, kind in (("@", "at"), ("+", "plus"), ("://", "scheme"), ("IBAN", "iban")):
        out.add_word(word, (kind, len(word)))
    for kind, cues in (("account", ACCOUNT_CUES), ("secret", SECRET_CUES), ("street", STREET_CUES)):
        for cue in cues:
            for form in {cue, cue.capitalize(), cue.upper()} if kind != "street" else {cue.capitalize()}:
                out.add_word(form, (kind, len(form)))
    out.make_automaton()
    return out


def find(text: str, anchors) -> list[tuple[str, int, int]]:
    """All spans of a text, by kind in the order of KINDS, then by start."""
    spans: dict[str, list[tuple[int, int]]] = {}
    after = dict.fromkeys(KINDS, 0)

    def take(kind: str, start: int, end: int, good: bool = True) -> None:
        after[kind] = end
        if good:
            spans.setdefault(kind, []).append((start, end))

    for last, (cue, n) in anchors.iter(text):
        at = last - n + 1
        if cue == "digit":
            if at >= after["ip"] and (m := IP.match(text, at)):
                take("ip", at, m.end(), all(len(p.lstrip("0")) < 4 and int(p) <= 255 for p in m.group().split(".")))
            elif at >= after["ip"]:  # no later digit of the run can begin an address either
                after["ip"] = RUN.match(text, at).end()
            if at >= after["card"]:
                if m := CARD.match(text, at):
                    digits = m.group().replace(" ", "").replace("-", "")
                    take("card", at, m.end(), 13 <= len(digits) <= 19 and luhn(digits))
        elif cue == "at":
            start, stop = at, after["email"]
            while start > stop and text[start - 1] in LOCAL:
                start -= 1
            if start < at and (m := DOMAIN.match(text, at + 1)):
                take("email", start, m.end())
        elif cue == "plus":
            if at >= after["phone"] and (m := PHONE.match(text, at)):
                take("phone", at, m.end(), 9 <= sum(c.isdigit() for c in m.group()) <= 15)
        elif cue == "scheme":
            start = at
            while start > after["login"] and text[start - 1].isalnum() and text[start - 1].isascii():
                start -= 1
            if start < at and (m := LOGIN.match(text, last + 1)):
                take("login", start, m.end())
        elif cue == "iban":
            if m := IBAN.search(text, last + 1, last + 60):
                if m.start() >= after["iban"] and m.start() - last <= 12 and iban_ok(m.group()):
                    take("iban", m.start(), m.end())
        elif cue == "account":
            if (m := ACCOUNT.match(text, last + 1)) and m.start(1) >= after["account"]:
                take("account", *m.span(1))
        elif cue == "secret":
            # at most five characters lie between a cue and its value, so a cue inside the last value is not looked at again
            if last + 6 >= after["secret"] and (m := SECRET.match(text, last + 1)) and m.start(1) >= after["secret"]:
                take("secret", *m.span(1))
        elif cue == "street":
            left = max(after["address"], at - 80)
            if m := HOUSE.search(text[left:at]):
                take("address", left + m.start(), last + 1)
    return [(k, a, b) for k in KINDS for a, b in spans.get(k, ())]


def redact(text: str, spans: list[tuple[str, int, int]]) -> str:
    """The text with every span replaced by its kind in angle brackets; overlapping spans become one."""
    out, at = [], 0
    for kind, a, b in sorted(spans, key=lambda s: (s[1], -s[2])):
        if a >= at:
            out += [text[at:a], f"<{kind.upper()}>"]
        at = max(at, b)
    return "".join(out) + text[at:]


DIGESTS = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string"


def scan(docs: DataFrame) -> DataFrame:
    """Counts and spans per document, in one pass without a shuffle."""

    def scanned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        anchors = automaton()
        for batch in batches:
            rows: list[list] = [[] for _ in range(7)]
            for doc_id, text in zip(batch.column("doc_id").to_pylist(), batch.column("text"), strict=True):
                found = find(text.as_py() or "", anchors)
                base = ",".join(f"{k}:{a}:{b}" for k, a, b in found if k in BASE)
                counts = [sum(k == kind for k, _, _ in found) for kind in BASE]
                for column, value in zip(rows, [doc_id, *counts, hashlib.sha256(base.encode()).hexdigest(), ",".join(f"{k}:{a}:{b}" for k, a, b in found)], strict=True):
                    column.append(value)
            names = [x.split()[0] for x in DIGESTS.split(", ")]
            types = [pa.int64()] * 5 + [pa.string()] * 2
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(rows, types, strict=True)], names=names)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(scanned, DIGESTS)


def redacted(docs: DataFrame) -> DataFrame:
    """The documents with all columns, personal data in text replaced; n_chars, where there is one, follows the text."""

    def cleaned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        anchors = automaton()
        for batch in batches:
            texts = []
            for value in batch.column("text"):
                text = value.as_py()
                spans = find(text, anchors) if text else []
                texts.append(redact(text, spans) if spans else text)
            out = {name: batch.column(name) for name in batch.schema.names}
            out["text"] = pa.array(texts, batch.schema.field("text").type)
            yield pa.RecordBatch.from_pydict(out)

    out = docs.mapInArrow(cleaned, docs.schema)
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else out


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
