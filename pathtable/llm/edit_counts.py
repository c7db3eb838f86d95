"""Edit-aware token counts: a tree of pre-token counts per document, of which an edit re-encodes only what it touches.

A text is cut into pre-tokens; neighbouring ones form segments, the nodes of a balanced tree in text order whose subtrees hold sums
of characters and tokens. An edit looks its segments up by the sums, takes them out with the boundary context on both sides, cuts
and encodes that stretch anew, puts the new segments in, and mends the sums on the way up; all other segments stay as they are.
The context grows until both ends of the new cut fall in with the old one, so counts equal those of a whole recount.

A tree is kept between calls as two arrays beside the text, the characters and the tokens of its segments: counted() makes them,
edited() applies a table of edits to them and hands on new ones, without counting a document again.

Defined cases: null text is empty (no tokens); edits beyond the text's end are clipped to it; empty insertions and empty
ranges are fine; null parts of an edit count as 0 or empty; edits of a document are applied in order of seq; edits of unknown
documents or null ids touch nothing; an empty table gives an empty table; repeated rows are counted one by one.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import pandas as pd
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pathtable.llm.tokens import SPLIT, Encoder, vocabulary

#: Pieces of a segment. A piece is what stands between two single blanks or line feeds, or else a pre-token.
SEGMENT = 16
#: Characters of context on either side of a stretch that is cut anew; longer than any special string.
CONTEXT = 64
_SPLIT = regex.compile(SPLIT)


def pieces(text: str, specials: tuple[str, ...] = ()) -> list[str]:
    """Cut a text where the splitter always cuts. Plain texts need no regular expression."""
    if any(s in text for s in specials):
        # a special string is a piece, and what stands on either side of it is cut by itself
        parts = regex.split("(" + "|".join(map(regex.escape, specials)) + ")", text)
        return [p for i, x in enumerate(parts) for p in ([x] if i % 2 else _SPLIT.findall(x))]
    words = text.replace("\n", " \n").split(" ")
    if "" in words[1:] or "\n" in words or text.split() != text.replace("\n", " ").strip(" ").split(" "):
        return _SPLIT.findall(text)
    out = [w if w[0] == "\n" else " " + w for w in words[1:]]
    return [words[0], *out] if words[0] else out


class Node:
    """A segment and the sums over its subtree."""

    __slots__ = ("text", "tokens", "left", "right", "n", "chars", "total")

    def __init__(self, text: str, tokens: int):
        self.text, self.tokens, self.left, self.right = text, tokens, None, None
        self.n, self.chars, self.total = 1, len(text), tokens

    def mend(self) -> Node:
        n, chars, total = 1, len(self.text), self.tokens
        for kid in (self.left, self.right):
            if kid is not None:
                n, chars, total = n + kid.n, chars + kid.chars, total + kid.total
        self.n, self.chars, self.total = n, chars, total
        return self


def built(segments: list[tuple[str, int]]) -> Node | None:
    """A balanced tree of segments."""
    if not segments:
        return None
    m = len(segments) // 2
    node = Node(*segments[m])
    node.left, node.right = built(segments[:m]), built(segments[m + 1 :])
    return node.mend()


def joined(a: Node | None, b: Node | None) -> Node | None:
    """The tree of a's segments before b's; the roots are drawn by size, which keeps it balanced."""
    if a is None or b is None:
        return a or b
    if (a.n * 40503 + b.n * 9973 + a.chars) % (a.n + b.n) < a.n:
        a.right = joined(a.right, b)
        return a.mend()
    b.left = joined(a, b.left)
    return b.mend()


def parted(t: Node | None, k: int) -> tuple[Node | None, Node | None]:
    """The first k segments and the others."""
    if t is None:
        return None, None
    here = t.left.n if t.left else 0
    if k <= here:
        a, t.left = parted(t.left, k)
        return a, t.mend()
    t.right, b = parted(t.right, k - here - 1)
    return t.mend(), b


def listed(t: Node | None) -> list[tuple[str, int]]:
    out, todo = [], []
    while t is not None or todo:
        while t is not None:
            todo.append(t)
            t = t.left
        t = todo.pop()
        out.append((t.text, t.tokens))
        t = t.right
    return out


class CountTree:
    """Segments of pre-tokens with sums of (characters, tokens)."""

    def __init__(self, text: str, count, segments: list[tuple[str, int]] | None = None):
        self.count = count  # tokens of a list of pre-tokens, as a list of numbers
        self.specials: tuple[str, ...] = getattr(count, "specials", ())
        self.encoded = 0  # pre-tokens encoded so far
        self.root = built(self._segments(pieces(text, self.specials)) if segments is None else segments)

    @classmethod
    def restored(cls, text: str, chars: list[int], tokens: list[int], count) -> CountTree:
        """The tree that state() describes; nothing is encoded."""
        segments, at = [], 0
        for c, t in zip(chars, tokens, strict=True):
            segments.append((text[at : at + c], t))
            at += c
        return cls(text, count, segments)

    def state(self) -> tuple[str, list[int], list[int]]:
        """The text, and the characters and the tokens of its segments."""
        s = self.segments
        return "".join(x for x, _ in s), [len(x) for x, _ in s], [t for _, t in s]

    def _segments(self, words: list[str]) -> list[tuple[str, int]]:
        self.encoded += len(words)
        n = self.count(words)
        return [("".join(words[i : i + SEGMENT]), sum(n[i : i + SEGMENT])) for i in range(0, len(words), SEGMENT)]

    @property
    def segments(self) -> list[tuple[str, int]]:
        return listed(self.root)

    @property
    def total(self) -> int:
        return self.root.total if self.root else 0

    @property
    def length(self) -> int:
        return self.root.chars if self.root else 0

    def _find(self, place: int) -> int:
        """Number of the segment that holds a character; the number of segments if the text ends before it."""
        t, at = self.root, 0
        while t is not None:
            left = t.left.chars if t.left else 0
            if place < left:
                t = t.left
                continue
            at += t.left.n if t.left else 0
            place -= left
            if place < len(t.text):
                return at
            place -= len(t.text)
            at += 1
            t = t.right
        return at

    def _before(self, k: int) -> int:
        """Characters before segment k."""
        t, out = self.root, 0
        while t is not None:
            here = t.left.n if t.left else 0
            if k <= here:
                t = t.left
                continue
            out += (t.left.chars if t.left else 0) + len(t.text)
            k -= here + 1
            t = t.right
        return out

    def _text(self, lo: int, hi: int) -> str:
        """The text of segments lo to hi, the latter not included."""
        out: list[str] = []

        def walk(t, first):
            if t is None or first >= hi or first + t.n <= lo:
                return
            here = first + (t.left.n if t.left else 0)
            walk(t.left, first)
            if lo <= here < hi:
                out.append(t.text)
            walk(t.right, here + 1)

        walk(self.root, 0)
        return "".join(out)

    def edit(self, start: int, removed: int, inserted: str) -> None:
        """Put inserted in place of removed characters from start on."""
        n = self.length
        start = max(0, min(start, n))
        stop = max(start, min(start + max(0, removed), n))
        if self.root is None:
            self.root = built(self._segments(pieces(inserted, self.specials)))
            return
        size = self.root.n
        lo, hi = max(0, min(self._find(start), size) - 1), min(size, self._find(stop) + 2)
        while True:
            before = self._before(lo)
            old = self._text(lo, hi)
            new = old[: start - before] + inserted + old[stop - before :]
            words, fits_left, fits_right = self._cut(self._context(lo, -1), new, self._context(hi, 1))
            if fits_left and fits_right:
                break
            lo, hi = lo - (not fits_left), hi + (not fits_right)
        a, rest = parted(self.root, lo)
        _, b = parted(rest, hi - lo)
        self.root = joined(joined(a, built(self._segments(words))), b)

    def _context(self, k: int, way: int) -> str:
        """At least CONTEXT characters before segment k (way -1) or from it on (way 1), as far as the text goes."""
        size, m = self.root.n, 1
        while True:
            lo, hi = (max(0, k - m), k) if way < 0 else (k, min(size, k + m))
            got = self._text(lo, hi)
            if len(got) >= CONTEXT or (lo == 0 if way < 0 else hi == size):
                return got[-CONTEXT:] if way < 0 else got
            m *= 2

    def _cut(self, left: str, new: str, right: str) -> tuple[list[str], bool, bool]:
        """Pre-tokens of new between its neighbours; do the neighbours' own cuts stay as they are?"""
        whole, a, b = left + new + right, len(left), len(left) + len(new)
        spans, at = [], 0
        for p in pieces(whole, self.specials):
            spans.append((at, at + len(p)))
            at += len(p)
        edges = {s for s, _ in spans} | {len(whole)}
        fits_left = not left or a in edges
        # behind the stretch the cut agrees if it has an edge there and the next pre-token is the old one
        fits_right = not right or b in edges
        if fits_right and right:
            fits_right = b + len(pieces(right, self.specials)[0]) in edges
        return [whole[s:e] for s, e in spans if a <= s and e <= b], fits_left, fits_right


def counter(path: str | None = None):
    """Tokens of each pre-token, from a bounded cache."""
    enc = Encoder.of(path)
    cache = enc.__dict__.setdefault("piece_counts", {})

    def count(words: list[str]) -> list[int]:
        new = list(set(words).difference(cache))
        if len(cache) + len(new) > 500_000:
            cache.clear()
            new = list(set(words))
        for w, ids in zip(new, enc.stretches(new), strict=True):
            cache[w] = len(ids) // 4
        return [cache[w] for w in words]

    count.specials = enc.specials
    return count


def script(doc_id: int | None, length: int) -> list[tuple[int, int, str]]:
    """The edits that the query applies to a document: an insertion, a removal and a replacement at hashed places."""
    h = zlib.crc32(str(doc_id).encode())
    at = [(h >> s) % (length + 1) for s in (0, 5, 11)]
    return [(at[0], 0, f" edit {h % 1000}, it's new\n"), (at[1], 7 + h % 60, ""), (at[2], 5, f"x{h % 97} \n\n")]


def apply_edits(text: str, edits: list[tuple[int, int, str]]) -> str:
    for start, removed, inserted in edits:
        start = max(0, min(start, len(text)))
        text = text[:start] + inserted + text[max(start, min(start + removed, len(text))) :]
    return text


STATE = "text string, seg_chars array<int>, seg_tokens array<int>"
EDITS = "array<struct<seq:long,start:long,removed:long,inserted:string>>"


def counted(docs: DataFrame, id_col: str = "doc_id", text: str = "text", path: str | None = None) -> DataFrame:
    """doc_id, text, seg_chars, seg_tokens of each row: the documents' trees. A document's tokens are the sum of seg_tokens."""
    path = vocabulary(path)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        count = counter(path)
        for b in batches:
            rows = [(i, *CountTree(t if isinstance(t, str) else "", count).state()) for i, t in zip(b["doc_id"], b["text"], strict=True)]
            yield pd.DataFrame(rows, columns=["doc_id", "text", "seg_chars", "seg_tokens"])

    return docs.selectExpr(f"cast(`{id_col}` as bigint) as doc_id", f"`{text}` as text").mapInPandas(run, "doc_id long, " + STATE)


def edited(state: DataFrame, edits: DataFrame, path: str | None = None) -> DataFrame:
    """state (as counted() or edited() gives it) after a table of edits: doc_id, seq, start, removed, inserted.

    Beside the new state: tokens_before, tokens_after, pieces_reencoded. A document's edits follow each other, so one row has them all.
    """
    e = edits.where(F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.sort_array(F.collect_list(F.struct(*[F.col(c).cast(t).alias(c) for c, t in (("seq", "long"), ("start", "long"), ("removed", "long"), ("inserted", "string"))]))).alias("edits"))
    return _applied(state.join(e, "doc_id", "left").withColumn("edits", F.coalesce("edits", F.array().cast(EDITS))), path)


def _applied(state: DataFrame, path: str | None, whole: bool = True) -> DataFrame:
    """The edits in the column edits applied to a state, or to bare texts, which are counted first (whole false: without the new state)."""
    path, made = vocabulary(path), "seg_chars" in state.columns

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        count = counter(path)
        for b in batches:
            rows = []
            for k, (i, t, todo) in enumerate(zip(b["doc_id"], b["text"], b["edits"], strict=True)):
                t = t if isinstance(t, str) else ""
                tree = CountTree.restored(t, b["seg_chars"].iat[k], b["seg_tokens"].iat[k], count) if made else CountTree(t, count)
                first, n, built_ = tree.total, tree.length, tree.encoded
                for x in todo:
                    tree.edit(int(x["start"] or 0), int(x["removed"] or 0), x["inserted"] or "")
                rows.append((i, first, tree.total, len(todo), n, tree.length, built_, tree.encoded - built_, *(tree.state() if whole else ())))
            yield pd.DataFrame(rows, columns=[x.split(" ")[0] for x in schema.split(", ")])

    schema = "doc_id long, tokens_before long, tokens_after long, n_edits long, chars_before long, chars_after long, pieces_built long, pieces_reencoded long" + (", " + STATE if whole else "")
    return state.mapInPandas(run, schema)


def script_column(doc_id: Column, length: Column) -> Column:
    """script() as an array of edits; a null id counts as the text None."""
    h = F.crc32(F.coalesce(doc_id.cast("string"), F.lit("None")).cast("binary"))
    at = [F.shiftright(h, s) % (length + 1) for s in (0, 5, 11)]
    parts = [(at[0], F.lit(0), F.concat(F.lit(" edit "), (h % 1000).cast("string"), F.lit(", it's new\n"))), (at[1], 7 + h % 60, F.lit("")), (at[2], F.lit(5), F.concat(F.lit("x"), (h % 97).cast("string"), F.lit(" \n\n")))]
    return F.array(*[F.struct(F.lit(k).alias("seq"), a.alias("start"), r.alias("removed"), i.alias("inserted")) for k, (a, r, i) in enumerate(parts)]).cast(EDITS)


def edit_report(docs: DataFrame, id_col: str = "doc_id", text: str = "text", path: str | None = None, edits: Column | None = None) -> DataFrame:
    """Tokens of each document before and after its edits, and how many pre-tokens were encoded for either.

    edits is an array column of docs; without it each document gets the three edits of script().
    """
    todo = script_column(F.col(f"`{id_col}`"), F.length(F.coalesce(F.col(f"`{text}`"), F.lit("")))) if edits is None else F.coalesce(edits.cast(EDITS), F.array().cast(EDITS))
    d = docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), F.col(f"`{text}`").alias("text"), todo.alias("edits"))
    return _applied(d, path, False)
