"""Personal data by anchor expansion.

One Aho-Corasick pass finds anchors: at-signs, plus signs, digits, schemes and
identifier cues in any case. A deterministic local parser looks at the surroundings
of each anchor, expands to the span's boundaries and validates it (shape, octets,
Luhn, check sums); the anchors inside a number that was parsed are passed over. Base kinds equal the leftmost,
non-overlapping matches of their patterns; a span that fails its check is
dropped and not tried again.

Edge cases: null and empty texts have no spans (the digest is that of the empty
string); offsets are code points, end exclusive; repeated rows each get a row.
"""

from __future__ import annotations

import hashlib
import re
from itertools import product

import ahocorasick
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from dedupcap.llm.runtime import per_document, rewrite_documents

BASE_KINDS = ("email", "ip", "card", "phone")
EXTRA_KINDS = ("login_url", "iban", "ssn", "secret")
KINDS = BASE_KINDS + EXTRA_KINDS

# Cues and their kinds; those of CASELESS count in any case.
CUES = {"@": "email", "+": "phone", "://": "login_url", "AKIA": "secret", "ghp_": "secret", "sk-": "secret", "api_key": "secret", "password": "secret", "-----BEGIN": "secret"}
CASELESS = {"iban": "iban", "ssn": "ssn"}
DIGITS = "0123456789"

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_RUN = re.compile(r"[0-9]+")
_IP = re.compile(r"[0-9]+(?:\.[0-9]+)(?:\.[0-9]+)(?:\.[0-9]+)")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_LOGIN = re.compile(r"[A-Za-z0-9._%+-]+:[^\s/@:]+@[A-Za-z0-9.-]+")
_IBAN = re.compile(r"(?i:iban)[\s:]{1,3}([A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]){11,30})")
_SSN = re.compile(r"(?i:ssn)[\s:#]{1,3}([0-9]{3}-[0-9]{2}-[0-9]{4})")
_SECRET = re.compile(
    r"AKIA[0-9A-Z]{16}|ghp_[A-Za-z0-9]{20,}|sk-[A-Za-z0-9_-]{20,}"
    r"|(?:api_key|password)[\x20\"']{0,3}[=:][\x20\"']{0,3}[^\s\"',;]{6,}"
    r"|-----BEGIN [A-Z ]*PRIVATE KEY-----(?:[A-Za-z0-9+/=\s]*-----END [A-Z ]*PRIVATE KEY-----)?"
)


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if k % 2:
            d = d * 2 - 9 * (d > 4)
        total += d
    return total % 10 == 0


def iban_valid(value: str) -> bool:
    s = value.replace(" ", "")
    return 15 <= len(s) <= 34 and int("".join(str(int(c, 36)) for c in s[4:] + s[:4])) % 97 == 1


class Finder:
    def __init__(self):
        self.anchors = ahocorasick.Automaton()
        cues = CUES | {"".join(x): kind for cue, kind in CASELESS.items() for x in product(*((c.lower(), c.upper()) for c in cue))}
        for cue, kind in (cues | dict.fromkeys(DIGITS, "number")).items():
            self.anchors.add_word(cue, (len(cue), kind))
        self.anchors.make_automaton()

    def spans(self, text: str | None) -> list[tuple[str, int, int]]:
        """(kind, start, end) by kind as listed, then start."""
        if not text:
            return []
        found: dict[str, list[tuple[int, int]]] = {k: [] for k in KINDS}
        card_from = ip_from = 0
        for last, (size, kind) in self.anchors.iter(text):
            if kind != "number":
                getattr(self, f"_{kind}")(text, last - size + 1, found[kind])
                continue
            if last >= card_from:
                card_from = self._card(text, last, found["card"])
            if last >= ip_from:
                ip_from = self._ip(text, last, found["ip"])
        return [(kind, a, b) for kind in KINDS for a, b in found[kind]]

    @staticmethod
    def _email(text, at, out):
        floor = out[-1][1] if out else 0
        start = at
        while start > floor and text[start - 1] in _LOCAL:
            start -= 1
        if start < at and at >= floor and (m := _DOMAIN.match(text, at + 1)):
            out.append((start, m.end()))

    @staticmethod
    def _phone(text, at, out):
        if (m := _PHONE.match(text, at)) and 8 <= sum(c.isdigit() for c in m[0]) <= 15:
            out.append(m.span())

    @staticmethod
    def _login_url(text, at, out):
        if m := _LOGIN.match(text, at + 3):
            out.append(m.span())

    @staticmethod
    def _iban(text, at, out):
        if (m := _IBAN.match(text, at)) and (not out or m.start(1) >= out[-1][1]):
            body = m[1].rstrip()
            for cut in range(len(body), 14, -1):  # the longest prefix with a right check sum
                if body[cut - 1] != " " and iban_valid(body[:cut]):
                    out.append((m.start(1), m.start(1) + cut))
                    return

    @staticmethod
    def _ssn(text, at, out):
        if (m := _SSN.match(text, at)) and m[1][:3] not in ("000", "666") and m[1][0] != "9":
            out.append(m.span(1))

    @staticmethod
    def _secret(text, at, out):
        if (m := _SECRET.match(text, at)) and (not out or m.start() >= out[-1][1]):
            out.append(m.span())

    @staticmethod
    def _card(text, at, out) -> int:
        """The place up to which digits are settled."""
        m = _CARD.match(text, at)
        if not m:
            return at + 1
        if m.end() - at >= 16:
            digits = m[0].replace(" ", "").replace("-", "")
            if 16 <= len(digits) <= 19 and luhn(digits):
                out.append(m.span())
        return m.end()

    @staticmethod
    def _ip(text, at, out) -> int:
        m = _IP.match(text, at)
        if not m:
            return _RUN.match(text, at).end()  # a later start in the same run of digits fails in the same way
        if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split(".")):
            out.append(m.span())
        return m.end()


def merged(spans: list[tuple[str, int, int]]) -> list[tuple[int, int, str]]:
    """Disjoint (start, end, kind), the kind of the earliest and longest span."""
    out: list[list] = []
    for a, b, kind in sorted(((a, b, k) for k, a, b in spans), key=lambda s: (s[0], -s[1])):
        if out and a < out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b, kind])
    return [tuple(x) for x in out]


def redacted(text: str | None, finder: Finder) -> str | None:
    if not text or not (spans := finder.spans(text)):
        return text
    parts, at = [], 0
    for a, b, kind in merged(spans):
        parts += [text[at:a], f"<{kind.upper()}>"]
        at = b
    return "".join([*parts, text[at:]])


SCHEMA = T.StructType([*[T.StructField(f"n_{k}", T.LongType()) for k in BASE_KINDS], T.StructField("base_sha256", T.StringType()), T.StructField("spans", T.StringType())])


def _joined(spans) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def find_personal_data(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Counts by base kind, the digest of base spans, and all spans of every row."""

    def make():
        finder = Finder()

        def score(texts):
            every = [finder.spans(t) for t in texts]
            base = [[s for s in x if s[0] in BASE_KINDS] for x in every]
            counts = [[sum(s[0] == kind for s in x) for x in base] for kind in BASE_KINDS]
            return [*counts, [hashlib.sha256(_joined(x).encode()).hexdigest() for x in base], [_joined(x) for x in every]]

        return score

    return per_document(df, id_col, text_col, make, SCHEMA)


def redact(df: DataFrame, text_col: str = "text", length_col: str | None = "n_chars") -> DataFrame:
    """Every row with each span replaced by its kind, such as ``<EMAIL>``."""

    def make():
        finder = Finder()
        return lambda texts: [redacted(t, finder) for t in texts]

    return rewrite_documents(df, text_col, make, length_col)
