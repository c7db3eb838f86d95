"""Language identification by a byte convolutional network in numpy.

Filters of several widths read the one-hot bytes of a fixed-length window; each is rectified and max-pooled over the
window, and a softmax layer gives the languages. A filter over one-hot bytes is a sum of table rows, one for each byte of
its width, so training updates rows of tables, and prediction looks pairs of bytes up in tables folded two by two.

The network learns from a bounded sample of labelled documents outside the held-out part: a few windows of each, cut where the
documents are, of which only those with a low hash leave their task. Prediction covers every
window of the whole text; a document's language is the one with the highest mean log-probability over its windows.

Defined cases: null text, empty text and text without a letter are `und` with score 0; without any labelled document every
text is `und`; an empty table gives an empty table; repeated rows are predicted one by one. Language, source and id
are never inputs of a prediction.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import regex
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pathtable.llm.common import crc_mod

#: Bytes of a window, filter widths, filters of each width.
LENGTH, WIDTHS, FILTERS = 256, (2, 3, 4), 16
#: Bound of the labelled sample: documents of a language, and windows of a document.
DOCS, WINDOWS = 300, 4
STEPS, BATCH, RATE, SEED = 500, 96, 0.01, 7
HELD = (4, 2)
_LETTER = regex.compile(r"\p{L}")
_FOLD = np.frombuffer(bytes(range(256)).lower(), np.uint8)  # ASCII capitals count as small letters


@dataclass
class Network:
    langs: list[str]
    tables: list[np.ndarray]  # width x 256 x FILTERS, for each width
    bias: list[np.ndarray]
    out: np.ndarray  # features x languages
    out_bias: np.ndarray
    folded: list | None = None


STEP = LENGTH - max(WIDTHS) + 1


def windows(raw: bytes) -> np.ndarray:
    """All windows of a text, the last padded with blanks; they overlap by the widest filter less one."""
    a = _FOLD[np.frombuffer(raw, np.uint8)]
    n = max(1, -(-max(0, len(a) - LENGTH) // STEP) + 1)
    padded = np.full((n - 1) * STEP + LENGTH, 32, np.uint8)
    padded[: len(a)] = a
    return np.lib.stride_tricks.as_strided(padded, (n, LENGTH), (STEP, 1))


def train(texts: list[str], labels: list[str]) -> Network | None:
    """Fit on windows drawn at even places of texts."""
    xs, ys = [], []
    for t, lang in zip(texts, labels, strict=True):
        w = windows(t.encode("utf-8", "surrogatepass"))
        xs += list(w[np.unique(np.linspace(0, len(w) - 1, min(WINDOWS, len(w))).astype(int))])
        ys += [lang] * (len(xs) - len(ys))
    return fit(np.array(xs, np.uint8).reshape(-1, LENGTH), ys)


def fit(x: np.ndarray, labels: list[str]) -> Network | None:
    """Fit by Adam on windows."""
    langs = sorted(set(labels))
    if not langs:
        return None
    y = np.array([langs.index(lang) for lang in labels])
    rng = np.random.default_rng(SEED)
    params = [rng.normal(0, 0.15, (w, 256, FILTERS)).astype(np.float32) for w in WIDTHS]
    params += [np.zeros(FILTERS, np.float32) for _ in WIDTHS]
    params += [rng.normal(0, 0.2, (FILTERS * len(WIDTHS), len(langs))).astype(np.float32), np.zeros(len(langs), np.float32)]
    m, v = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params]
    k = len(WIDTHS)
    # each language weighs the same, whatever its share of the sample
    share = 1.0 / np.bincount(y, minlength=len(langs))[y]
    share /= share.sum()
    for step in range(1, STEPS + 1):
        pick = rng.choice(len(x), min(BATCH, len(x)), p=share)
        xb, yb = x[pick], y[pick]
        n = len(pick)
        feats, tops = [], []
        for i, w in enumerate(WIDTHS):
            span = LENGTH - w + 1
            z = params[k + i] + sum(params[i][j][xb[:, j : j + span]] for j in range(w))
            top = z.argmax(1)
            tops.append(top)
            feats.append(np.take_along_axis(z, top[:, None], 1)[:, 0])
        pooled = np.concatenate(feats, 1)
        live = np.maximum(pooled, 0)
        logits = live @ params[2 * k] + params[2 * k + 1]
        p = np.exp(logits - logits.max(1, keepdims=True))
        p /= p.sum(1, keepdims=True)
        p[np.arange(n), yb] -= 1
        p /= n
        grads = [np.zeros_like(q) for q in params]
        grads[2 * k], grads[2 * k + 1] = live.T @ p, p.sum(0)
        back = (p @ params[2 * k].T) * (pooled > 0)
        for i, w in enumerate(WIDTHS):
            g = back[:, i * FILTERS : (i + 1) * FILTERS]
            grads[k + i] = g.sum(0)
            for j in range(w):
                byte = np.take_along_axis(xb, tops[i] + j, 1)
                np.add.at(grads[i][j], (byte, np.arange(FILTERS)[None, :]), g)
        for q, (a, g) in enumerate(zip(params, grads, strict=True)):
            m[q] = 0.9 * m[q] + 0.1 * g
            v[q] = 0.99 * v[q] + 0.01 * g * g
            a -= RATE * (1 - 0.9 * step / STEPS) * (m[q] / (1 - 0.9**step)) / (np.sqrt(v[q] / (1 - 0.99**step)) + 1e-7)
    return Network(langs, params[:k], params[k : 2 * k], params[2 * k], params[2 * k + 1])


def _folded(net: Network) -> list:
    """For each width: (offset, table) of byte pairs, and of a single byte if the width is odd."""
    if net.folded is None:
        net.folded = []
        for t, b in zip(net.tables, net.bias, strict=True):
            pairs = [(j, (t[j][:, None, :] + t[j + 1][None, :, :]).reshape(65536, FILTERS)) for j in range(0, len(t) - 1, 2)]
            pairs[0] = (0, pairs[0][1] + b)
            net.folded.append((pairs, t[-1] if len(t) % 2 else None))
    return net.folded


def log_probs(net: Network, x: np.ndarray) -> np.ndarray:
    """Log-probability of each language for each window."""
    feats = np.empty((len(x), FILTERS * len(WIDTHS)), np.float32)
    for lo in range(0, len(x), 64):
        xb = np.ascontiguousarray(x[lo : lo + 64]).T  # positions first: the pooled maximum then runs over whole planes
        one = xb.astype(np.intp)
        two = (one[:-1] << 8) | one[1:]
        for i, (w, (pairs, single)) in enumerate(zip(WIDTHS, _folded(net), strict=True)):
            span = LENGTH - w + 1
            z = None
            for j, t in pairs:
                got = t.take(two[j : j + span], 0)
                z = got if z is None else np.add(z, got, out=z)
            if single is not None:
                z += single.take(one[w - 1 : w - 1 + span], 0)
            feats[lo : lo + 64, i * FILTERS : (i + 1) * FILTERS] = z.max(0)
    logits = np.maximum(feats, 0) @ net.out + net.out_bias
    logits -= logits.max(1, keepdims=True)
    return logits - np.log(np.exp(logits).sum(1, keepdims=True))


def predict(net: Network | None, texts: list[str | None]) -> list[tuple[str, float]]:
    """(language, score from 0 to 1) of each text."""
    raws = [t.encode("utf-8", "surrogatepass") if net and isinstance(t, str) and _LETTER.search(t) else None for t in texts]
    out: list[tuple[str, float]] = [("und", 0.0)] * len(texts)
    group: list[tuple[int, np.ndarray]] = []
    held = 0

    def flush():
        nonlocal group, held
        if group:
            lp = log_probs(net, np.concatenate([w for _, w in group]))
            at = 0
            for i, w in group:
                mean = lp[at : at + len(w)].mean(0)
                at += len(w)
                best = int(mean.argmax())
                p = np.exp(mean - mean.max())
                out[i] = (net.langs[best], float(p[best] / p.sum()))
        group, held = [], 0

    for i, raw in enumerate(raws):
        if raw is None:
            continue
        w = windows(raw)
        group.append((i, w))
        held += len(w)
        if held >= 2048:
            flush()
    flush()
    return out


def sample(docs: DataFrame, id_col: str = "doc_id", text: str = "text", lang: str = "lang") -> tuple[np.ndarray, list[str]]:
    """Windows of at most DOCS labelled documents of each language outside the held-out part, chosen by hash, and their languages."""
    m, r = HELD
    d = docs.select(F.col(f"`{id_col}`").alias("id"), F.encode(F.col(f"`{text}`"), "utf-8").alias("raw"), F.col(f"`{lang}`").cast("string").alias("lang"))
    d = d.where(F.col("lang").isNotNull() & F.col("raw").isNotNull() & (F.length("raw") > 0) & (crc_mod(F.col("id"), m) != r))
    # four times as many as are wanted leave their task, whatever the size of the table
    sizes = {x["lang"]: x["count"] for x in d.groupBy("lang").count().collect()}
    spot = F.pmod(F.xxhash64("id", F.lit("sample")), F.lit(1 << 30))
    share = F.element_at(F.create_map(*[F.lit(v) for g, n in sizes.items() for v in (g, (1 << 30) * min(1.0, 4 * DOCS / n))]), F.col("lang")) if sizes else F.lit(0.0)
    places = F.greatest(F.ceil((F.length("raw") - LENGTH) / STEP), F.lit(0))  # the number of the last window
    cut = F.array_distinct(F.transform(F.sequence(F.lit(0), F.lit(WINDOWS - 1)), lambda k: F.floor(places * k / (WINDOWS - 1))))
    some = d.where(spot < share).select("lang", spot.alias("spot"), "id", F.crc32("raw").alias("crc"), F.transform(cut, lambda k: F.substring("raw", (k * STEP + 1).cast("int"), F.lit(LENGTH))).alias("cut"))
    order = Window.partitionBy("lang").orderBy("spot", "id", "crc")
    rows = some.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= DOCS).select("lang", "cut").collect()
    got = sorted((x["lang"], bytes(w)) for x in rows for w in x["cut"])
    x = np.frombuffer(b"".join(w.ljust(LENGTH) for _, w in got), np.uint8).reshape(-1, LENGTH)
    return _FOLD[x], [g for g, _ in got]


def language_report(docs: DataFrame, id_col: str = "doc_id", text: str = "text", lang: str = "lang", net: Network | None = None) -> DataFrame:
    """doc_id, held_out, lang_pred, score for each row of docs."""
    net = net or fit(*sample(docs, id_col, text, lang))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            got = predict(net, b["text"].tolist())
            yield pd.DataFrame({"doc_id": b["doc_id"], "held_out": b["held_out"], "lang_pred": [g[0] for g in got], "score": [g[1] for g in got]})

    m, r = HELD
    d = docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), (crc_mod(F.col(f"`{id_col}`"), m) == r).alias("held_out"), F.col(f"`{text}`").alias("text"))
    return d.mapInPandas(run, "doc_id long, held_out boolean, lang_pred string, score double")
