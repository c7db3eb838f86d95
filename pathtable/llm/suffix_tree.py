"""Probabilistic suffix tree over token sequences: contexts of previous words, kept by count and divergence, longest suffix decides.

Symbols are the words that the training texts hold, the text's end, and one symbol for every other word. A context is a run of the
tokens before a token, the text's start included, and reaches over word boundaries. Level by level, contexts of k tokens are
counted on the training texts. A context stays if it was seen LEAST times and the log-likelihood ratio of its next tokens against
the shorter suffix (count times divergence) is at least GAIN nats: both bounds are absolute, so more text keeps more contexts. A
longer context is tried where its suffix was kept with two next tokens or more, and where the run without its last token was tried or
has a suffix with one next token. (Below a suffix with one next token the divergence is always less than GAIN.) A kept context's distribution is smoothed by that of its suffix with as much weight as it has distinct
next tokens, down to the additive estimate of single tokens, so each context has a distribution over the symbols. A text's score is
the even mixture, over whole texts, of the tree and of the additive model: never more than log10 2 below the additive one, above
it as soon as the order of the words is likely. gain is the difference of the two a token.

Plan: texts become chunks of a bounded size, a row each, which hold their tokens as numbers; they are hashed once and stay where they
are. A level's contexts and next tokens go from the chunks to shards by the context's hash, as sorted arrays packed into one value
a chunk and shard; sums and verdicts come back the same way. A context seen HOT times or more is dealt by its next tokens
as well, its sums meet in a second step, and only they go back to the chunks that asked. The tree is never on the driver.

Divergence is summed from log-probabilities in eighths of a nat. Tokens and contexts are 56-bit hashes; next tokens cross
the network as 32 bits of theirs, within their context.

Defined cases: null and empty texts have only the end token; without training documents nothing is known and no context is
kept; an empty table gives an empty table; repeated rows are counted and scored one by one.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathtable.llm.arrays import distinct_of, grouped, pack, unpack, widest
from pathtable.llm.common import crc_mod, durable, placed, setting
from pathtable.llm.hashing import MIX, mixed, utf8, word_hashes

#: Most tokens of a context; least count of a context; least count times divergence in nats.
ORDER, LEAST, GAIN = 3, 2, 6.0
#: Documents whose crc32 has this remainder are held out.
HELD = (7, 2)
#: Hashes of the text's start and end, which are no words. Hashes are kept as 56 bits.
FIRST, LAST, KEPT_BITS = np.uint64(0x9E3779B97F4A7C), np.uint64(0xC2B2AE3D27D4EB), np.uint64(8)
#: Bytes of text of a chunk; bytes of text to a shard; count from which a context is dealt by its next tokens as well. Every chunk
#: has a row for every shard, so few large ones are cheaper; PIECE is how many pairs a shard sums at once.
CHUNK, SHARD, HOT, PIECE = 9_000_000, 40_000_000, 400_000, 500_000
#: Rows of a shard that come to a worker at once; bytes of rows that leave it at once. A shard's rows are tens of MB in all.
BATCH, FRAME = 16, 4 << 20


def tokens(text: str | None) -> list[bytes]:
    """Words with A-Z lowered; bytes.lower and bytes.split know just the ASCII letters and the six ASCII blanks."""
    return utf8(text).lower().split()


def chunk_row(ids: list, held: list[bool], hashes: list[np.ndarray]) -> bytes:
    """Documents as numbers: ids, which of them are null or held out, tokens of each, distinct tokens, tokens by their number."""
    h = np.concatenate([x for w in hashes for x in (np.array([FIRST]), w >> KEPT_BITS, np.array([LAST]))])
    order, number = grouped(h)
    vocab = h[order][np.append(True, np.diff(number) > 0)]
    # frequent tokens get small numbers, which pack better
    places = np.bincount(number)
    rank = np.argsort(np.argsort(-places, kind="stable"), kind="stable")
    tok = np.empty(len(h), np.int64)
    tok[order] = rank[number]
    by_rank = np.empty(len(vocab), np.uint64)
    by_rank[rank] = vocab
    gone = np.array([i is None or pd.isna(i) for i in ids])
    flags = (gone * 2 + np.array(held, bool)).astype(np.uint8)
    numbers = np.array([0 if g else int(i) for i, g in zip(ids, gone, strict=True)], np.int64).view(np.uint64)
    return pack(numbers, flags, widest(np.array([len(w) + 1 for w in hashes])), by_rank, widest(tok))


class Chunk:
    """A chunk's tokens in a row, and what is known of them level by level."""

    def __init__(self, data: bytes, least: int = LEAST, hot: int = HOT):
        self.least, self.hot_from = least, hot
        ids, flags, sizes, self.vocab, tok = unpack(data)
        self.ids, self.null, self.held, self.sizes = ids.view(np.int64), flags >> 1 == 1, flags & 1 == 1, sizes.astype(np.int64)
        self.tok = tok.astype(np.int64)
        self.starts = np.cumsum(self.sizes + 1) - self.sizes - 1
        self.train = np.repeat(~self.held, self.sizes + 1)
        self.open = np.ones(len(self.tok), bool)
        self.open[self.starts] = False
        self.h = self.vocab[self.tok] << KEPT_BITS
        self.gram = mixed(self.h)  # hash of the run of tokens that ends at a place, one longer with each level
        self.level = 0

    def singles(self) -> tuple[np.ndarray, np.ndarray]:
        """Distinct tokens in order, and their count in the chunk's training texts."""
        order = np.argsort(self.vocab)
        self.place = order
        return self.vocab[order], np.bincount(self.tok, self.train, len(self.vocab)).astype(np.int64)[order]

    def learn_singles(self, counts: np.ndarray, floor: float) -> None:
        n = np.zeros(len(self.vocab), np.int64)
        n[self.place] = counts
        self.known = n[self.tok] > 0
        self.base = self.p = (n[self.tok] + 1) / floor
        self.n = np.append(0, n[self.tok][:-1])  # count of the context before a place
        self.more = self.open.copy()  # may the context at a place be longer?
        self.sure = np.zeros(len(self.tok), bool)  # has a kept context before a place one next token, the one that stands there?

    def contexts(self) -> None:
        """The next level's contexts in order of hash, with their next tokens."""
        at = np.flatnonzero(self.more & (self.n >= self.least))
        if not self.level:
            self._words(at)
        else:
            ctx = self.gram[at - 1] >> KEPT_BITS
            order, number = grouped(ctx)
            at = at[order]
            first = np.append(True, np.diff(number) > 0)[: len(at)]
            self.ctx = ctx[order][first]
            # within a context by next token
            bits = np.uint64(max(1, len(self.ctx)).bit_length())
            both = (number.astype(np.uint64) << (np.uint64(64) - bits)) | (self.h[at] >> bits)
            order, self.pair = grouped(both)
            self.at = at[order]
            self.of = number[order][np.append(True, np.diff(self.pair) > 0)[: len(at)]]  # each pair's context
        pair = self.pair
        start = np.append(True, np.diff(pair) > 0)[: len(pair)]
        ctx_n = self.n[self.at[start]][np.append(True, np.diff(self.of) > 0)[: len(self.of)]]
        self.next = (self.h[self.at][start] >> np.uint64(32)).astype(np.uint32)
        self.count = np.bincount(pair, self.train[self.at], len(self.of)).astype(np.int64)
        self.low = np.minimum(np.round(-8 * np.log(self.p[self.at][start])), 255).astype(np.uint8)
        self.hot = ctx_n >= self.hot_from
        self.ctx_n = ctx_n

    def _words(self, at: np.ndarray) -> None:
        """Contexts of one token and their pairs by a single sort: both tokens have small numbers already."""
        own = mixed(self.vocab << KEPT_BITS) >> KEPT_BITS
        by_hash = np.argsort(own)
        rank = np.empty(len(own), np.uint64)
        rank[by_hash] = np.arange(len(own), dtype=np.uint64)
        bits = max(1, len(own) - 1).bit_length()
        left = np.uint64(64 - 2 * bits)
        key = (rank[self.tok[at - 1]] << np.uint64(bits) | self.tok[at].astype(np.uint64)) << left
        order, self.pair = grouped(key)
        self.at = at[order]
        start = np.append(True, np.diff(self.pair) > 0)[: len(at)]
        word = (key[order][start] >> np.uint64(64 - bits)).astype(np.int64)
        first = np.append(True, np.diff(word) > 0)[: len(word)]
        self.of = np.cumsum(first) - 1
        self.ctx = own[by_hash][word[first]]

    def learn(self, total: np.ndarray, kinds: np.ndarray) -> None:
        """Counts of the pairs and distinct next tokens of the contexts (0: not kept) that contexts() named."""
        t = kinds[self.of][self.pair]
        kept = t > 0
        at, t, x = self.at[kept], t[kept], total[self.pair][kept]
        n = self.ctx_n[self.of][self.pair][kept]
        p = self.p.copy()
        p[at] = (x + t * self.p[at]) / (n + t)
        self.p = p
        # the run that ends at a place is the context one place on; behind a context with one next token it is as frequent as that
        seen = np.where(self.sure, self.n, 0)
        seen[self.at] = total[self.pair]
        longer = np.zeros(len(self.tok), bool)
        longer[at] = t > 1
        self.sure[at] = (t == 1) & (x > 0)
        self.level += 1
        self.gram = np.append(np.uint64(0), mixed(self.gram[:-1] * MIX[12] + self.h[1:] + np.uint64(self.level)))
        self.n = np.append(0, seen[:-1])
        self.more = longer
        self.more[self.level :] &= self.open[: -self.level]  # a context does not go beyond the text's start


ROW = "kind byte, shard int, chunk long, data binary"
#: Kinds of rows: sums asked for by a chunk, the same of contexts dealt by next token and those contexts; sums sent back, verdicts
#: on hot contexts sent back, hot contexts' parts; distinct tokens and all tokens of a shard, in the column chunk.
ASK, HOT_ASK, HOT_CONTEXTS, BACK, HOT_BACK, PART, DISTINCT, TOTAL = range(8)


def _row(kind: int, shard: int, chunk: int, *arrays: np.ndarray) -> tuple:
    return kind, shard, chunk, pack(*arrays)


def _frame(rows: list[tuple]) -> pd.DataFrame:
    return pd.DataFrame(rows, columns=["kind", "shard", "chunk", "data"])


def _frames(rows: Iterable[tuple]) -> Iterator[pd.DataFrame]:
    """Rows in frames of FRAME bytes, made as they are asked for."""
    some, size = [], 0
    for r in rows:
        some.append(r)
        size += len(r[3])
        if size >= FRAME:
            yield _frame(some)
            some, size = [], 0
    if some:
        yield _frame(some)


def _cut(hashes: np.ndarray, shards: int) -> np.ndarray:
    """Where the shards begin in sorted 56-bit hashes: each has an even range of them."""
    return np.searchsorted(hashes, (np.arange(shards + 1).astype(object) * (1 << 56) // shards).astype(np.uint64))


def _pair_shards(c: Chunk, pick: np.ndarray, shards: int) -> np.ndarray:
    """The shards of pairs of hot contexts."""
    return ((mixed(c.ctx[c.of[pick]] + c.next[pick].astype(np.uint64)) >> np.uint64(32)) * np.uint64(shards) >> np.uint64(32)).astype(np.int64)


def _asked(c: Chunk, chunk: int, shards: int) -> list[tuple]:
    """A level's rows of a chunk. The shards' ranges cover 56 bits; hot contexts are dealt by the pair's hash."""
    rows = []
    hot = c.hot[c.of]
    for flag in (False, True):
        pick = np.flatnonzero(hot == flag)
        if not len(pick):
            continue
        of, nxt, n, low = c.of[pick], c.next[pick], c.count[pick], c.low[pick]
        if flag:
            shard = _pair_shards(c, pick, shards)
            groups = [(s, np.flatnonzero(shard == s)) for s in np.unique(shard).tolist()]
        else:
            edge = _cut(c.ctx[of], shards)
            groups = [(s, slice(lo, hi)) for s, (lo, hi) in enumerate(zip(edge[:-1].tolist(), edge[1:].tolist(), strict=True)) if hi > lo]
        for s, g in groups:
            own, size = np.unique(of[g], return_counts=True)
            ctx = c.ctx[own]
            rows.append(_row(HOT_ASK if flag else ASK, s, chunk, np.diff(ctx, prepend=np.uint64(0)), widest(size), nxt[g], widest(n[g]), low[g]))
    return rows + _by_range(HOT_CONTEXTS, chunk, shards, c.ctx[c.hot])


def _by_range(kind: int, chunk: int, shards: int, ctx: np.ndarray, *others: np.ndarray) -> list[tuple]:
    """Sorted contexts, and what goes with them, as a row for each shard's range."""
    edge = _cut(ctx, shards).tolist()
    return [_row(kind, s, chunk, ctx[lo:hi], *(x[lo:hi] for x in others)) for s, (lo, hi) in enumerate(zip(edge, edge[1:], strict=False)) if hi > lo]


def _read(data: bytes) -> tuple[np.ndarray, ...]:
    """Contexts, pairs' contexts, next tokens, counts and log-probabilities of a row as _asked() gives it."""
    step, size, nxt, n, low = unpack(data)
    ctx = np.cumsum(step, dtype=np.uint64)
    return ctx, np.repeat(np.arange(len(ctx), dtype=np.int32), size.astype(np.int64)), nxt, n, low


def _sums(rows: list[tuple], shards: int, least: int, gain: float, piece: int = PIECE) -> Iterator[tuple]:
    """The rows of one shard and kind summed: rows that go back, and parts of hot contexts. The rows given are let go as they are read."""
    kind, shard = rows[0][:2]
    if kind == HOT_CONTEXTS:
        yield from rows
        return
    chunks, got = [r[2] for r in rows], []
    for k, r in enumerate(rows):
        rows[k] = r[:3]
        got.append(_read(r[3]))
    # no sum is above that of all counts, and no context has more next tokens than there are pairs
    narrow = max(sum(int(g[3].sum()) for g in got), sum(len(g[1]) for g in got)) < 1 << 32
    sums, verdicts = ([np.zeros(len(g[j]), np.uint32 if narrow else np.int64) for g in got] for j in (1, 0))
    for some in _pieces(kind, shard, shards, got, max(1, -(-sum(len(g[1]) for g in got) // piece))):
        ctx, own = distinct_of([g[0][c] for g, (c, _) in zip(got, some, strict=True)])
        at = np.cumsum([0, *(len(g[0][c]) for g, (c, _) in zip(got, some, strict=True))])
        of = np.concatenate([own[at[k] + g[1][p] - c.start] for k, (g, (c, p)) in enumerate(zip(got, some, strict=True))])
        nxt, n, low = (np.concatenate([g[j][p] for g, (_, p) in zip(got, some, strict=True)]) for j in (2, 3, 4))
        bits = np.uint64(max(1, len(ctx)).bit_length())
        keys = (of.astype(np.uint64) << (np.uint64(64) - bits)) | (nxt.astype(np.uint64) << np.uint64(32) >> bits)
        if bits > 32:
            raise ValueError("too many contexts in a shard")
        order, number = grouped(keys)
        pair = np.empty(len(keys), np.int64)
        pair[order] = number
        first = order[np.append(True, np.diff(number) > 0)[: len(order)]]
        x = np.bincount(pair, n, len(first)).astype(np.int64)
        owner = of[first]
        total = np.bincount(owner, x, len(ctx))
        kinds = np.bincount(owner, x > 0, len(ctx)).astype(np.int64)
        # sum of x (ln x + low / 8); less n ln n it is the log-likelihood ratio against the shorter suffix
        part = np.bincount(owner, x * (np.log(np.maximum(x, 1)) + low[first] / 8), len(ctx))
        if kind == HOT_ASK:
            yield from _by_range(PART, -1, shards, ctx, total.astype(np.uint64), kinds.astype(np.uint64), part.view(np.uint64))
        kinds = np.where((total >= least) & (part - total * np.log(np.maximum(total, 1)) >= gain), kinds, 0)
        done = 0
        for k, (c, p) in enumerate(some):
            verdicts[k][c] = kinds[own[at[k] : at[k + 1]]]
            here = len(got[k][1][p])
            sums[k][p] = x[pair[done : done + here]]
            done += here
    for chunk, x, kinds in zip(chunks, sums, verdicts, strict=True):
        yield _row(BACK, shard, chunk, widest(x), widest(kinds), np.array([kind], np.uint8))


def _pieces(kind: int, shard: int, shards: int, got: list[tuple], pieces: int) -> Iterator[list[tuple]]:
    """A shard's pairs in parts that can be summed one by one: of each row the contexts, and the pairs of this part. Parts are ranges of
    the contexts; those of hot contexts go by next token, and each part has all contexts."""
    if kind == HOT_ASK:
        part = [mixed(g[2].astype(np.uint64)) % np.uint64(pieces) for g in got]
        for j in range(pieces):
            yield [(slice(0, len(g[0])), np.flatnonzero(q == j)) for g, q in zip(got, part, strict=True)]
        return
    inner = np.array([((shard * pieces + j) << 56) // (shards * pieces) for j in range(1, pieces)], np.uint64)
    cuts = [np.array([0, *np.searchsorted(g[0], inner), len(g[0])]) for g in got]
    ends = [np.array([*np.searchsorted(g[1], c[:-1]), len(g[1])]) for g, c in zip(got, cuts, strict=True)]
    for j in range(pieces):
        yield [(slice(int(c[j]), int(c[j + 1])), slice(int(e[j]), int(e[j + 1]))) for c, e in zip(cuts, ends, strict=True)]


def _by_shard(batches: Iterator[pd.DataFrame], work, kinds: bool = True) -> Iterator[pd.DataFrame]:
    """work on the rows of each shard (kinds true: and kind) of a partition sorted by them."""
    held: list[tuple] = []
    for b in batches:
        for r in b.itertuples(index=False):
            if held and (r.shard != held[0][1] or kinds and r.kind != held[0][0]):
                yield from _frames(work(held))
                held = []
            held.append((r.kind, r.shard, r.chunk, bytes(r.data)))
    if held:
        yield from _frames(work(held))


def _single_sums(rows: list[tuple], *_) -> Iterator[tuple]:
    got = [unpack(r[3]) for r in rows]
    keys, own = distinct_of([np.cumsum(g[0], dtype=np.uint64) for g in got])
    x = np.bincount(own, np.concatenate([g[1] for g in got]), len(keys)).astype(np.int64)
    word = (x > 0) & (keys != FIRST)
    yield DISTINCT, rows[0][1], int(word.sum()), b""
    yield TOTAL, rows[0][1], int(x[word].sum()), b""
    done = 0
    for r, g in zip(rows, got, strict=True):
        yield _row(BACK, r[1], r[2], widest(x[own[done : done + len(g[0])]]))
        done += len(g[0])


def _hot_sums(rows: list[tuple], gain: float) -> Iterator[tuple]:
    """Parts of a shard's hot contexts put together: distinct next tokens, or 0, for each chunk that has them."""
    got = [unpack(r[3]) for r in rows if r[0] == PART]
    ctx, own = distinct_of([g[0] for g in got])
    total, kinds, part = (np.bincount(own, np.concatenate([g[k].view(t) for g in got]), len(ctx)) for k, t in ((1, np.uint64), (2, np.uint64), (3, np.float64)))
    kept = np.where(part - total * np.log(np.maximum(total, 1)) >= gain, kinds, 0).astype(np.int64)
    for r in rows:
        if r[0] == HOT_CONTEXTS:
            yield _row(HOT_BACK, r[1], r[2], widest(kept[np.searchsorted(ctx, unpack(r[3])[0])]))


SCORES = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double, gain double"


def lm_report(docs: DataFrame, id_col: str = "doc_id", text: str = "text", order: int = ORDER, least: int = LEAST, gain: float = GAIN, chunk_bytes: int = CHUNK, shard_bytes: int = SHARD, hot: int = HOT, piece: int = PIECE) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, gain for each row of docs."""
    m, r = HELD
    d = docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), (crc_mod(F.col(f"`{id_col}`"), m) == r).alias("held_out"), F.col(f"`{text}`").alias("text"))
    spark = d.sparkSession

    def deal(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        ids, held, hashes, size, made = [], [], [], 0, TaskContext.get().partitionId() << 32

        def row():
            return pd.DataFrame({"chunk": [made], "data": [chunk_row(ids, held, hashes)]})

        for b in batches:
            for lo in range(0, len(b), 500):
                part = b.iloc[lo : lo + 500]
                raws = [utf8(t) for t in part["text"]]
                for i, h, raw, w in zip(part["doc_id"], part["held_out"], raws, word_hashes(raws), strict=True):
                    ids.append(i)
                    held.append(bool(h))
                    hashes.append(w)
                    size += len(raw) + 16
                    if size >= chunk_bytes:
                        yield row()
                        ids, held, hashes, size, made = [], [], [], 0, made + 1
        if ids:
            yield row()

    size = d.select(F.sum(F.octet_length("text"))).first()[0] or 0
    shards = max(1, -(-size // shard_bytes))
    # checkpointed in partitions by chunk, which the levels below keep: the chunks are not shuffled again
    dealt = placed(d.mapInPandas(deal, "chunk long, data binary"), max(1, -(-size // chunk_bytes)), "chunk")

    def opened(data: bytes, known: pd.DataFrame, level: int, floor: float) -> Chunk:
        """A chunk with all it has been told of the levels before; known is sorted by level and shard."""
        c = Chunk(data, least, hot)
        keys, _ = c.singles()
        if not level:
            return c
        by = {k: g for k, g in known.groupby("level")}
        got = by.get(0)
        back = [unpack(x)[0] for x in got["data"]] if got is not None else []
        c.learn_singles(np.concatenate(back).astype(np.int64), floor)
        for k in range(1, level):
            c.contexts()
            total, kinds = np.zeros(len(c.of), np.int64), np.zeros(len(c.ctx), np.int64)
            dealt_out = c.hot[c.of]
            pair_shard = _pair_shards(c, np.flatnonzero(dealt_out), shards)
            light: list[list[np.ndarray]] = [[], []]
            verdicts: list[np.ndarray] = []
            for kind, shard, packed in by[k][["kind", "shard", "data"]].itertuples(index=False) if k in by else ():
                x = unpack(packed)
                if kind == HOT_BACK:
                    verdicts.append(x[0])
                elif x[2][0] == HOT_ASK:
                    total[np.flatnonzero(dealt_out)[pair_shard == shard]] = x[0]
                else:
                    light[0].append(x[0].astype(np.int64))
                    light[1].append(x[1].astype(np.int64))
            if light[0]:
                total[~dealt_out], kinds[~c.hot] = np.concatenate(light[0]), np.concatenate(light[1])
            if verdicts:
                kinds[c.hot] = np.concatenate([x.astype(np.int64) for x in verdicts])
            c.learn(total, kinds)
        return c

    def asks(level: int, floor: float):
        def run(d: pd.DataFrame, known: pd.DataFrame) -> pd.DataFrame:
            rows: list[tuple] = []
            for chunk, data in zip(d["chunk"], d["data"], strict=True):
                c = opened(data, known.sort_values(["level", "shard"], kind="stable"), level, floor)
                if level:
                    c.contexts()
                    rows += _asked(c, chunk, shards)
                    continue
                keys, n = c.singles()
                edge = _cut(keys, shards)
                rows += [_row(ASK, s, chunk, np.diff(keys[lo:hi], prepend=np.uint64(0)), widest(n[lo:hi])) for s, (lo, hi) in enumerate(zip(edge[:-1].tolist(), edge[1:].tolist(), strict=True)) if hi > lo]
            return _frame(rows)

        return run

    def with_known(known: DataFrame | None, run, schema: str) -> DataFrame:
        k = known if known is not None else spark.createDataFrame([], ROW + ", level int")
        return dealt.groupBy("chunk").cogroup(k.groupBy("chunk")).applyInPandas(run, schema)

    floor, train_tokens, known = 1.0, 0, None
    for level in range(order + 1):
        work = _sums if level else _single_sums
        rows = with_known(known, asks(level, floor), ROW).repartition(shards, "shard").sortWithinPartitions("kind", "shard")
        with setting(spark, "spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH)):
            got = durable(rows.mapInPandas(lambda b, work=work: _by_shard(b, lambda r: work(r, shards, least, gain, piece)), ROW))
        if not level:
            sums = dict(got.where(F.col("kind") >= DISTINCT).groupBy("kind").agg(F.sum("chunk")).collect())
            train_tokens = sums.get(TOTAL, 0)
            floor = float(train_tokens + sums.get(DISTINCT, 0) + 1)
        new = got.where(F.col("kind") == BACK)
        frequent = got.where(F.col("kind").isin(HOT_CONTEXTS, PART))
        if not frequent.isEmpty():
            # kept, as each later level reads it again
            new = new.union(durable(frequent.repartition(shards, "shard").sortWithinPartitions("shard").mapInPandas(lambda b: _by_shard(b, lambda r: _hot_sums(r, gain), False), ROW)))
        new = new.withColumn("level", F.lit(level))
        known = new if known is None else known.union(new)

    def score(d: pd.DataFrame, known: pd.DataFrame) -> pd.DataFrame:
        columns = [x.split(" ")[0] for x in SCORES.split(", ")]
        if d.empty:
            return pd.DataFrame(columns=columns)
        c = opened(d["data"].iloc[0], known.sort_values(["level", "shard"], kind="stable"), order + 1, floor)

        def total(x: np.ndarray) -> np.ndarray:
            return np.add.reduceat(np.where(c.open, x, 0), c.starts)

        b, t = total(np.log10(c.base)), total(np.log10(c.p))
        s = np.logaddexp(b * np.log(10), t * np.log(10)) / np.log(10) - np.log10(2)
        ids = pd.array(c.ids, "Int64")
        ids[c.null] = None
        out = pd.DataFrame({"doc_id": ids, "held_out": c.held, "n_tokens": c.sizes, "n_known": total(c.known.astype(np.int64)), "train_tokens": train_tokens, "base_score": b, "score": s})
        return out.assign(gain=(s - b) / c.sizes)[columns]

    return with_known(known, score, SCORES)
