"""Secret scans: an Aho-Corasick keyword pass, anchored patterns at its hits only, then embedded checksums.

One pass of the automaton over the ASCII-lowered text finds every keyword. A pattern is tried only at the place of its
keyword, so a text without keywords costs one scan. Runs of hex digits have no keyword of letters; for them the text is
folded to its character class and the automaton's keyword is a run of class marks. Tokens that carry a checksum of
their own (a CRC-32 in base 62) are reported only if it holds.

Defined cases: null and empty texts have no spans; matches of a kind never overlap and a failing match still consumes its
stretch; an empty table gives an empty table; repeated rows are scanned one by one.
"""

from __future__ import annotations

import hashlib
import re
import zlib
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame

from pathtable.llm.common import fresh

#: Kinds in the order of the contract, then those that the method adds.
KINDS = ("assign", "access", "hex", "tagged", "jwt", "pem")
_ANCHORED = {
    "assign": re.compile(r"""(?:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A),
    "access": re.compile(r"AKIA[A-Z0-9]+"),
    "tagged": re.compile(r"(?:gh[pousr]|npm)_[A-Za-z0-9]{36}(?![A-Za-z0-9])"),
    "jwt": re.compile(r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{16,}"),
    # to the END line of the same label; without one before the next dashes, to the end of the base64 lines
    "pem": re.compile(r"-----BEGIN ((?:[A-Z]+ ){0,3}PRIVATE KEY)-----(?:(?:(?!-----)[\s\S])*-----END \1-----|(?:\r?\n[A-Za-z0-9+/=]+(?=[\r\n]|\Z))*)"),
}
_HEX_RUN = re.compile(r"[0-9a-f]+")
#: Keywords of the automaton (in lower case) and the kind whose pattern starts there.
_KEYS = {k: "assign" for k in ("password", "passwd", "secret", "token", "api_key", "apikey")} | {"akia": "access", "ghp_": "tagged", "gho_": "tagged", "ghu_": "tagged", "ghs_": "tagged", "ghr_": "tagged", "npm_": "tagged", "eyj": "jwt", "-----begin ": "pem"}
_LEAST = {"assign": 6, "access": 20, "hex": 24}
_BASE62 = "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz"
_FOLD = bytes(ord("h") if chr(b) in "0123456789abcdef" else ord(".") for b in range(256))
_MARKS = b"h" * _LEAST["hex"]
_automaton = None


def automaton():
    global _automaton
    if _automaton is None:
        import ahocorasick

        a = ahocorasick.Automaton()
        for k, kind in _KEYS.items():
            a.add_word(k, (len(k), kind))
        a.make_automaton()
        _automaton = a
    return _automaton


def checksum_holds(token: str) -> bool:
    """The last six characters are the CRC-32, in base 62, of what stands between the prefix and them."""
    body, tail = token[token.index("_") + 1 : -6], token[-6:]
    n, out = zlib.crc32(body.encode()), ""
    while n:
        n, r = divmod(n, 62)
        out = _BASE62[r] + out
    return out.rjust(6, "0") == tail


def spans(text: str | None) -> list[tuple[int, int, int]]:
    """(start, kind number, end) of all secrets of a text, in order; code points, end exclusive."""
    if not text:
        return []
    raw = text.encode("utf-8", "surrogatepass")
    ascii_ = len(raw) == len(text)
    lowered = text.lower() if ascii_ else raw.lower().decode("utf-8", "surrogatepass")
    hits: dict[str, list[int]] = {}
    for end, (n, kind) in automaton().iter(lowered):
        hits.setdefault(kind, []).append(end - n + 1)
    out = []
    for kind, starts in hits.items():
        pattern, k, free = _ANCHORED[kind], KINDS.index(kind), 0
        for s in sorted(starts):
            if s < free or (m := pattern.match(text, s)) is None:
                continue
            free = m.end()
            if kind == "assign":
                good = len(m[1]) >= _LEAST[kind]
            elif kind == "access":
                good = len(m[0]) >= _LEAST[kind]
            else:
                good = kind != "tagged" or checksum_holds(m[0])
            if good:
                out.append((s, k, free))
    if raw.translate(_FOLD).find(_MARKS) >= 0:
        k = KINDS.index("hex")
        out += [(m.start(), k, m.end()) for m in _HEX_RUN.finditer(text) if m.end() - m.start() >= _LEAST["hex"]]
    out.sort()
    return out


def told(found: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in found)


def secret_report(docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """A row a document: counts of the base kinds, digest of the base spans, all spans."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            found = [spans(t if isinstance(t, str) else None) for t in b["text"]]
            base = [[x for x in f if x[1] < 3] for f in found]
            yield pd.DataFrame(
                {
                    "doc_id": b["doc_id"],
                    **{f"n_{KINDS[k]}": [sum(x[1] == k for x in f) for f in base] for k in range(3)},
                    "base_sha256": [hashlib.sha256(told(f).encode()).hexdigest() for f in base],
                    "spans": [told(f) for f in found],
                }
            )

    d = docs.selectExpr(f"cast(`{id_col}` as bigint) as doc_id", f"`{text}` as text")
    return d.mapInPandas(run, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")


def masked(text: str | None) -> str | None:
    """The text with each secret replaced by its kind in angle brackets; overlapping spans become one mark."""
    found = spans(text)
    if not found:
        return text
    out, at = [], 0
    for a, k, b in found:
        if a >= at:
            out += [text[at:a], f"<{KINDS[k]}>"]
        at = max(at, b)
    return "".join([*out, text[at:]])


def mask(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs with secrets masked; all columns stay, and so do all rows."""
    (new,) = fresh(docs, "masked_text")

    def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for s in batches:
            yield pd.Series([masked(t) if isinstance(t, str) else None for t in s], dtype=object)

    from pyspark.sql import functions as F

    f = F.pandas_udf(run, "string")
    d = docs.withColumn(new, f(F.col(f"`{text}`")))
    return d.select(*[F.col(new).alias(c) if c == text else F.col(f"`{c}`") for c in docs.columns])
