"""Personal data by anchor expansion.

One Aho-Corasick automaton finds anchors in a text: at-signs, plus signs, digits, URL schemes and identifier cues such as
``account`` or ``password``, these in any case.  At each anchor a deterministic local parser expands to the exact boundary and
validates it.  Each kind's spans are the leftmost ones that do not overlap; a parser never reads left of its kind's last span.

Kinds, in order: email, ip, card, phone (the base kinds), then url, which needs a scheme, iban, which is found by its
country and check digits and has its country's length, and account, ssn and secret, which need a cue.  Spans are code
points, end exclusive.

A row needs only itself, so skew does not matter.  Defined results: a null or empty text has no spans; repeated rows are
each answered; an empty table gives an empty result; a ``carry`` column named like a result column is replaced by it.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Sequence

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import lists, map_texts

KINDS = ("email", "ip", "card", "phone", "url", "iban", "account", "ssn", "secret")
BASE = 4

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DIGITS = frozenset("0123456789")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"([0-9]++)\.([0-9]++)\.([0-9]++)\.([0-9]++)")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_URL = re.compile(r"[^\x00-\x20<>\"'`{}|\\^]+")
_GAP = re.compile(r"(?i:[\x20]*(?:number|no\.?|nr\.?)?[\x20]*[:=#]?[\x20]*)")
_IBAN = re.compile(r"[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9])+")
_ACCOUNT = re.compile(r"[0-9](?:[\x20-]?[0-9]){5,16}(?![0-9])")
_SSN = re.compile(r"([0-9]{3})-([0-9]{2})-([0-9]{4})(?![0-9-])")
_SECRET = re.compile(r"[\x20]*[:=][\x20]*[\"']?([A-Za-z0-9_./+=-]{8,})")

#: Countries and lengths of IBANs in the public registry.
IBAN_LENGTHS = {
    c[:2]: int(c[2:])
    for c in (
        "AD24 AE23 AL28 AT20 AZ28 BA20 BE16 BG22 BH22 BR29 BY28 CH21 CR22 CY28 CZ24 DE22 DK18 DO28 EE20 EG29 ES24 FI18 FO18 FR27 GB22 GE22 GI23 "
        "GL18 GR27 GT28 HR21 HU28 IE22 IL23 IQ23 IS26 IT27 JO30 KW30 KZ20 LB28 LC32 LI21 LT20 LU20 LV21 LY25 MC27 MD24 ME22 MK19 MR27 MT31 MU30 "
        "NL18 NO15 PK24 PL28 PS29 PT25 QA29 RO24 RS22 SA24 SC31 SE24 SI19 SK24 SM27 ST25 SV28 TL23 TN24 TR26 UA29 VA22 VG24 XK20"
    ).split()
}

#: Cues, in lower case.
CUES = {
    "account": ("account", "acct", "konto", "cuenta", "compte"),
    "ssn": ("ssn", "social security"),
    "secret": ("password", "passwd", "token", "secret", "api_key", "api-key", "apikey"),
}
SCHEMES = ("http://", "https://", "ftp://")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (1 + i % 2)
        total += d - 9 * (d > 9)
    return total % 10 == 0


#: A-Z in lower case and nothing else, so that places stay.
_LOWER = str.maketrans({c: chr(c + 32) for c in range(65, 91)})


def iban_end(text: str, at: int) -> int | None:
    """Where the IBAN at ``at`` ends, single spaces between its characters allowed; None if there is none."""
    length, m = IBAN_LENGTHS.get(text[at : at + 2]), _IBAN.match(text, at)
    if length is None or m is None or (at and text[at - 1].isalnum()):
        return None
    end, plain = at, []
    while end < m.end() and len(plain) < length:
        if text[end] != " ":
            plain.append(text[end])
        end += 1
    if len(plain) < length or text[end : end + 1].isalnum():
        return None
    return end if int("".join(str(int(c, 36)) for c in plain[4:] + plain[:4])) % 97 == 1 else None


def _automaton() -> ahocorasick.Automaton:
    anchors = ahocorasick.Automaton()
    for c in "0123456789":
        anchors.add_word(c, ("digit", 1))
    anchors.add_word("@", ("at", 1))
    anchors.add_word("+", ("plus", 1))
    for scheme in SCHEMES:
        anchors.add_word(scheme, ("url", len(scheme)))
    for kind, cues in CUES.items():
        for cue in cues:
            anchors.add_word(cue, (kind, len(cue)))
    anchors.make_automaton()
    return anchors


class Scanner:
    def __init__(self):
        self.anchors = _automaton()

    def spans(self, text: str) -> list[tuple[int, int, int]]:
        """(kind number, start, end), by kind and start."""
        found: list[tuple[int, int, int]] = []
        last = [0] * len(KINDS)  # where each kind's search goes on
        for end, (anchor, size) in self.anchors.iter(text.lower() if text.isascii() else text.translate(_LOWER)):
            p = end - size + 1
            if anchor == "digit":
                if p >= last[1] and not (p > last[1] and text[p - 1] in _DIGITS) and (m := _IP.match(text, p)):
                    last[1] = m.end()
                    if all(len(g.lstrip("0")) <= 3 and int(g[-4:]) <= 255 for g in m.groups()):
                        found.append((1, p, m.end()))
                if p >= last[2] and (m := _CARD.match(text, p)):
                    last[2] = m.end()
                    digits = m.group().replace(" ", "").replace("-", "")
                    if 13 <= len(digits) <= 19 and luhn(digits):
                        found.append((2, p, m.end()))
                if p - 2 >= last[5] and text[p - 2 : p] in IBAN_LENGTHS and (stop := iban_end(text, p - 2)):
                    last[5] = stop
                    found.append((5, p - 2, stop))
            elif anchor == "at":
                lo = p
                while lo > last[0] and text[lo - 1] in _LOCAL:
                    lo -= 1
                if lo < p and (m := _DOMAIN.match(text, p + 1)):
                    last[0] = m.end()
                    found.append((0, lo, m.end()))
            elif anchor == "plus":
                if p >= last[3] and (m := _PHONE.match(text, p)):
                    last[3] = m.end()
                    if 9 <= sum(c in _DIGITS for c in m.group()) <= 15:
                        found.append((3, p, m.end()))
            elif anchor == "url":
                if p >= last[4] and (m := _URL.match(text, end + 1)):
                    stop = end + 1 + len(m.group().rstrip(".,;:!?)]"))
                    if stop > end + 1:
                        last[4] = stop
                        found.append((4, p, stop))
            else:
                self._cued(text, anchor, end + 1, last, found)
        found.sort()
        return found

    @staticmethod
    def _cued(text: str, kind: str, at: int, last: list[int], found: list[tuple[int, int, int]]) -> None:
        number = KINDS.index(kind)
        if kind == "secret":
            if (m := _SECRET.match(text, at)) and m.start(1) >= last[number]:
                last[number] = m.end(1)
                found.append((number, m.start(1), m.end(1)))
            return
        at = _GAP.match(text, at).end()
        if at < last[number]:
            return
        m = {"account": _ACCOUNT, "ssn": _SSN}[kind].match(text, at)
        if not m:
            return
        if kind == "ssn" and (m[1] in ("000", "666") or m[1][0] == "9" or m[2] == "00" or m[3] == "0000"):
            return
        last[number] = m.end()
        found.append((number, m.start(), m.end()))


FIELDS = T.StructType([T.StructField("kind", T.ArrayType(T.StringType())), T.StructField("start", T.ArrayType(T.IntegerType())), T.StructField("end", T.ArrayType(T.IntegerType()))])


def find_pii(docs: DataFrame, text_col: str = "text", carry: Sequence[str] = ("doc_id",)) -> DataFrame:
    """The ``carry`` columns with ``kind``, ``start`` and ``end`` arrays, ordered by kind (as in KINDS) and start."""

    def make_kernel() -> Callable[[pa.Array], list[pa.Array]]:
        scanner = Scanner()

        def kernel(arr: pa.Array) -> list[pa.Array]:
            spans = [scanner.spans(t) for t in arr.to_pylist()]
            n = np.array([len(x) for x in spans], dtype=np.int64)
            flat = [s for x in spans for s in x]
            return [lists(pa.array([KINDS[s[0]] for s in flat], pa.string()), n), *[lists(pa.array([s[i] for s in flat], pa.int32()), n) for i in (1, 2)]]

        return kernel

    return map_texts(docs, text_col, carry, make_kernel, FIELDS)


def redact(docs: DataFrame, text_col: str = "text", carry: Sequence[str] = ("doc_id",)) -> DataFrame:
    """The ``carry`` columns with ``redacted``: each span replaced by its kind in brackets (the longest of overlapping ones)."""

    def make_kernel() -> Callable[[pa.Array], list[pa.Array]]:
        scanner = Scanner()

        def one(text: str) -> str:
            out, at = [], 0
            for kind, lo, hi in sorted(scanner.spans(text), key=lambda s: (s[1], -s[2])):
                if lo >= at:
                    out += [text[at:lo], f"[{KINDS[kind].upper()}]"]
                at = max(at, hi)
            return "".join([*out, text[at:]])

        return lambda arr: [pa.array([one(t) for t in arr.to_pylist()], pa.string())]

    return map_texts(docs, text_col, carry, make_kernel, T.StructType([T.StructField("redacted", T.StringType())]))


def op4_pii(spark, sf_dir: str) -> DataFrame:
    """Personal data of every document, with the base spans' digest."""
    found = find_pii(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    each = F.zip_with(F.arrays_zip("kind", "start"), F.col("end"), lambda ks, e: F.concat_ws(":", ks["kind"], ks["start"], e))
    base = F.filter(each, lambda s: F.substring_index(s, ":", 1).isin(*KINDS[:BASE]))
    count = lambda kind: F.size(F.filter("kind", lambda k: k == kind)).cast("long").alias(f"n_{kind}")
    return found.select("doc_id", *[count(k) for k in KINDS[:BASE]], F.sha2(F.concat_ws(",", base), 256).alias("base_sha256"), F.concat_ws(",", each).alias("spans"))
