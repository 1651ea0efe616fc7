"""Secret scans: an Aho-Corasick pass finds keywords, anchored patterns run only at those places, checksums decide last.

Kinds with a keyword are matched by patterns anchored at an Aho-Corasick hit, from left to right, so their spans equal
those of a leftmost non-overlapping search. Hexadecimal runs have no keyword; a vectorised run-length pass finds them.
Kinds with an embedded checksum (access tokens with a CRC-32 tail, payment-card numbers, IBANs) are kept only if it holds.

Cases: null text is empty and has no span. Repeated rows are scanned row by row; ids may be null or repeat. An empty table
gives an empty result. Other columns pass through `redact_documents` untouched, whatever their names.
"""

from __future__ import annotations

import hashlib
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import byte_slices, small_batches, text_bytes

# The order in which kinds are listed.
KINDS = ("assign", "access", "hex", "pat", "card", "iban")
BASE_KINDS = ("assign", "access", "hex")
_ASSIGN = re.compile(rb"""(?:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([a-z0-9+/_.=\-]+)""", re.I)
_ACCESS = re.compile(rb"AKIA[A-Z0-9]+")
_PAT = re.compile(rb"gh[pousr]_([0-9A-Za-z]{30})([0-9A-Za-z]{6})(?![0-9A-Za-z])")
_CARD = re.compile(rb"(?:[0-9]{16}|[0-9]{4}(?:[ -][0-9]{4}){3})(?![0-9])")
_IBAN = re.compile(rb"[A-Z]{2}[0-9]{2}(?: ?[0-9A-Z]{4}){2,7}(?: ?[0-9A-Z]{1,3})?(?![0-9A-Za-z])")
_KEYWORDS = {"password": "assign", "passwd": "assign", "secret": "assign", "token": "assign", "apikey": "assign", "api_key": "assign", "akia": "access", "ghp_": "pat", "gho_": "pat", "ghu_": "pat", "ghs_": "pat", "ghr_": "pat"}
_DIGITS62 = b"0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz"

_HEX = np.zeros(256, np.int8)
_HEX[[*range(48, 58), *range(97, 103)]] = 1
_DIGIT = np.zeros(256, np.int8)
_DIGIT[48:58] = 1
_automaton = None


def _machine():
    """The keyword automaton, built once a process."""
    global _automaton
    if _automaton is None:
        import ahocorasick

        _automaton = ahocorasick.Automaton()
        for word, kind in _KEYWORDS.items():
            _automaton.add_word(word, (len(word), kind))
        _automaton.make_automaton()
    return _automaton


def crc_tail_holds(body: bytes, tail: bytes) -> bool:
    value, out = zlib.crc32(body), []
    for _ in range(6):
        value, digit = divmod(value, 62)
        out.append(_DIGITS62[digit])
    return bytes(reversed(out)) == tail


def luhn_holds(digits: bytes) -> bool:
    ds = [c - 48 for c in digits if 48 <= c <= 57]
    total = sum(ds[-1::-2]) + sum(d * 2 - 9 * (d > 4) for d in ds[-2::-2])
    return total % 10 == 0 and len(set(ds)) > 1


def iban_holds(raw: bytes) -> bool:
    s = raw.replace(b" ", b"").decode()
    return 15 <= len(s) <= 34 and int("".join(str(int(c, 36)) for c in s[4:] + s[:4])) % 97 == 1


def _runs(member: np.ndarray, cuts: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray]:
    """Maximal runs of at least `least` set flags that don't cross a cut."""
    edge = np.flatnonzero(member[1:] != member[:-1]) + 1
    edge = np.unique(np.concatenate([[0], edge, cuts[cuts < len(member)], [len(member)]]))
    a, b = edge[:-1], edge[1:]
    keep = (b - a >= least) & (member[a] == 1)
    return a[keep], b[keep]


def find_spans(column: pa.Array) -> list[list[tuple[int, str, int]]]:
    """For each row its (start, kind, end) in code points, ordered by start and then as kinds are listed."""
    raw, offsets = text_bytes(column)
    rows = len(offsets) - 1
    found: list[list[tuple[int, str, int]]] = [[] for _ in range(rows)]
    if not len(raw):
        return found
    text = raw.tobytes()
    row_of = lambda at: int(np.searchsorted(offsets, at, "right")) - 1
    reach = {"assign": 0, "access": 0, "pat": 0}
    for last, (size, kind) in _machine().iter(text.lower().decode("latin-1")):
        start = last - size + 1
        if start < reach[kind]:
            continue
        row = row_of(start)
        end = int(offsets[row + 1])
        if kind == "assign":
            m = _ASSIGN.match(text, start, end)
            good = m and m.end(1) - m.start(1) >= 6
        elif kind == "access":
            m = _ACCESS.match(text, start, end)
            good = m and m.end() - start >= 20
        else:
            m = _PAT.match(text, start, end)
            good = m and crc_tail_holds(m[1], m[2])
        if m:
            reach[kind] = m.end()
            if good:
                found[row].append((start, kind, m.end()))
    for a, b in zip(*(x.tolist() for x in _runs(_HEX[raw], offsets, 24)), strict=True):
        found[row_of(a)].append((a, "hex", b))
    # rows stand side by side, so what is before a match is looked at by hand
    digit_a, _ = _runs(_DIGIT[raw], offsets, 4)  # cards and account numbers hold four digits or more in a row
    done = {"card": 0, "iban": 0}
    for at in digit_a.tolist():
        row = row_of(at)
        lo, hi = int(offsets[row]), int(offsets[row + 1])
        if at >= done["card"] and (at == lo or text[at - 1] not in b".0123456789") and (m := _CARD.match(text, at, hi)) and luhn_holds(m[0]):
            found[row].append((at, "card", m.end()))
            done["card"] = m.end()
    for at in _runs(_DIGIT[raw], offsets, 2)[0].tolist():
        row = row_of(at)
        lo, hi = int(offsets[row]), int(offsets[row + 1])
        if at - 2 >= max(lo, done["iban"]) and (at - 2 == lo or not text[at - 3 : at - 2].isalnum()) and 65 <= raw[at - 2] <= 90 and 65 <= raw[at - 1] <= 90 and (m := _IBAN.match(text, at - 2, hi)) and iban_holds(m[0]):
            found[row].append((at - 2, "iban", m.end()))
            done["iban"] = m.end()
    order = {k: i for i, k in enumerate(KINDS)}
    for row, spans in enumerate(found):
        if spans:
            lo = int(offsets[row])
            body = raw[lo : int(offsets[row + 1])]
            points = np.concatenate([[0], np.cumsum((body & 0xC0) != 0x80)])
            found[row] = sorted(((int(points[a - lo]), k, int(points[b - lo])) for a, k, b in spans), key=lambda s: (s[0], order[s[1]], s[2]))
    return found


def _joined(spans) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, k, b in spans)


def scan_documents(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row a document: counts of the base kinds, the digest of the base spans and all spans."""
    small_batches(docs.sparkSession)
    kind = docs.schema[doc_id].dataType.simpleString()

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in byte_slices(whole, "text"):
                spans = find_spans(batch.column("text"))
                base = [[s for s in x if s[1] in BASE_KINDS] for x in spans]
                counts = {f"n_{k}": pa.array([sum(s[1] == k for s in x) for x in base], pa.int64()) for k in BASE_KINDS}
                shas = pa.array([hashlib.sha256(_joined(x).encode()).hexdigest() for x in base])
                yield pa.RecordBatch.from_pydict({doc_id: batch.column("id"), **counts, "base_sha256": shas, "spans": pa.array([_joined(x) for x in spans], pa.string())})

    source = docs.selectExpr(f"`{doc_id}` as id", f"cast(`{text}` as string) as text")
    return source.mapInArrow(scan, f"`{doc_id}` {kind}, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")


def redact_documents(docs: DataFrame, text: str = "text", mask: str = "[secret]") -> DataFrame:
    """docs with every found span of `text` replaced by a mask; overlapping spans become one. All columns stay."""
    small_batches(docs.sparkSession)

    def redact(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in byte_slices(whole, text):
                at = batch.schema.get_field_index(text)
                spans, old = find_spans(batch.column(at)), batch.column(at)
                if any(spans):
                    new = old.to_pylist()
                    for i, found in enumerate(spans):
                        if found:
                            out, reach, s = [], 0, new[i]
                            for a, _, b in found:
                                if a >= reach:
                                    out += [s[reach:a], mask]
                                reach = max(reach, b)
                            new[i] = "".join([*out, s[reach:]])
                    batch = batch.set_column(at, batch.schema.field(at), pa.array(new, old.type))
                yield batch

    return docs.mapInArrow(redact, docs.schema)
