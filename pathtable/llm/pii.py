"""Personal data by candidate gradient boosting (native: DataFrame functions only).

Four base kinds are found by patterns and validated by rules. Beside them, loose generators propose further spans, which
may overlap; each is described by its format and its surroundings, boosted trees score it, and a threshold calibrated
on held-out rows selects it. A selected candidate never displaces a base span of its kind.

The trees are fitted on a fixed set of written examples, whose features are computed by the same expressions as those
of the corpus, so a fit is the same everywhere. Scoring is one sum of CASE expressions.

Defined cases: null and empty texts have no spans; very long digit runs or local parts are matched possessively, so
they neither recurse nor backtrack; an empty table gives an empty table; repeated rows are judged one by one.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Kinds in the order of the contract.
KINDS = ("email", "ip", "card", "phone")
_LOCAL = r"[A-Za-z0-9._%+-]"
#: The base patterns of the contract, written possessively and anchored so that a failed start is not tried again inside a run.
BASE = {
    "email": rf"(?:(?<!{_LOCAL})|\G){_LOCAL}++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9]){11,}+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: Generators of further candidates: kind they would have, a text that must occur, pattern.
LOOSE = (
    ("email", "at", r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{2,64}+ ?[\[(] ?at ?[\])] ?[A-Za-z0-9-]{2,63}+(?: ?(?:\.|[\[(] ?dot ?[\])]) ?[A-Za-z0-9-]{2,63}+){1,8}"),
    ("ip", ":", r"(?<![0-9A-Fa-f:])(?:[0-9A-Fa-f]{1,4}:){4,7}[0-9A-Fa-f]{1,4}(?![0-9A-Fa-f:])"),
    ("card", None, r"(?<![0-9A-Za-z.-])[0-9]{4}[ .-][0-9]{4,6}[ .-][0-9]{4,5}(?:[ .-][0-9]{1,4})?(?![0-9A-Za-z])"),
    ("phone", None, r"(?<![0-9A-Za-z.+-])(?:00[0-9]{1,3}[ .-]?)?(?:\([0-9]{2,4}\) ?|[0-9]{3}[ .-])[0-9]{3,4}[ .-][0-9]{4}(?![0-9A-Za-z.-]?[0-9])"),
)
#: Boosting: rounds, depth 2 trees, shrinkage; least share of true spans above the calibrated threshold.
ROUNDS, RATE, PRECISION = 16, 0.4, 0.95
FEATURES = ("kind", "n_digits", "n_chars", "n_separators", "checksum", "longest_run", "opens", "letters_before", "letters_after", "cue_for", "cue_against")
_FOR = r"(?i)(?:call|tel|phone|fax|mobile|contact|reach|whatsapp|card|visa|master|amex|credit|payment|mail|write|ip|host|server|addr|mac|anruf|telefon|llam|appel)[^.\n]{0,12}$"
_AGAINST = r"(?i)(?:order|invoice|version|isbn|ref|sku|build|serial|part|model|page|date|total|sum|price|ticket|case|nr|no|id|code|rev|v)[.:# ]{0,4}$"


def positions(text: Column, pattern: str, must: str | None = None) -> Column:
    """All matches of a pattern as (start, text), start in code points from 0.

    The gaps that a split leaves and the matches themselves alternate, so their lengths give every start.
    """
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    if must:
        found = F.when(F.contains(text, F.lit(must)), found)
    gaps = F.split(text, pattern)
    empty = F.array().cast("array<struct<start:int,s:string>>")
    walk = F.aggregate(
        F.arrays_zip(gaps.alias("g"), found.alias("m")),
        F.struct(F.lit(0).alias("at"), empty.alias("out")),
        lambda a, x: F.struct(
            (a["at"] + F.length(x["g"]) + F.coalesce(F.length(x["m"]), F.lit(0))).alias("at"),
            F.when(x["m"].isNull(), a["out"]).otherwise(F.array_append(a["out"], F.struct((a["at"] + F.length(x["g"])).alias("start"), x["m"].alias("s")))).alias("out"),
        ),
        lambda a: a["out"],
    )
    return F.when(F.size(found) > 0, walk).otherwise(empty)


def digits(s: Column) -> Column:
    return F.regexp_replace(s, "[^0-9]", "")


def luhn(d: Column) -> Column:
    """Does a string of digits pass the Luhn check?"""
    n = F.length(d)

    def worth(i):
        v = F.substring(d, i, F.lit(1)).try_cast("int")
        return F.when((n - i) % 2 == 1, v * 2 - F.when(v > 4, 9).otherwise(0)).otherwise(v)

    total = F.aggregate(F.sequence(F.lit(1), n), F.lit(0), lambda a, i: a + worth(i))
    return F.when(n > 0, total % 10 == 0).otherwise(F.lit(False))


def valid(kind: str, s: Column) -> Column:
    """The rule that a match of a base pattern must pass."""
    if kind == "ip":
        plain = F.regexp_replace(s, r"(?<![0-9])0+(?=[0-9])", "")
        return F.forall(F.split(plain, r"\."), lambda p: F.when(F.length(p) <= 3, p.cast("int") <= 255).otherwise(F.lit(False)))
    if kind == "card":
        return F.length(digits(s)).between(12, 19) & luhn(digits(s))
    if kind == "phone":
        return F.length(digits(s)).between(9, 15)
    return F.lit(True)


def base_spans(text: Column, kind: str) -> Column:
    """(start, k, end) of the base spans of a kind."""
    must = {"email": "@", "phone": "+"}.get(kind)
    k = KINDS.index(kind)
    good = F.filter(positions(text, BASE[kind], must), lambda x: valid(kind, x["s"]))
    return F.transform(good, lambda x: F.struct(x["start"].alias("start"), F.lit(k).alias("k"), (x["start"] + F.length(x["s"])).alias("end")))


def features(text: Column, kind: int, x: Column) -> Column:
    """Whole numbers that describe a candidate x of text, as a struct."""
    s, start = x["s"], x["start"]
    before = F.substring(text, F.greatest(start - 29, F.lit(1)), F.least(start, F.lit(30)))
    after = F.substring(text, start + F.length(s) + 1, F.lit(1))
    runs = F.transform(F.split(s, "[^0-9]+"), lambda r: F.length(r))
    num = lambda c: c.cast("int")
    return F.struct(
        start.alias("start"),
        (start + F.length(s)).alias("end"),
        F.lit(kind).alias("kind"),
        F.length(digits(s)).alias("n_digits"),
        F.length(s).alias("n_chars"),
        F.length(F.regexp_replace(s, "[A-Za-z0-9]", "")).alias("n_separators"),
        num(luhn(digits(s))).alias("checksum"),
        F.array_max(runs).alias("longest_run"),
        num(s.rlike(r"^[+(\[]|[\[(] ?at")).alias("opens"),
        num(before.rlike(r"[A-Za-z0-9]$")).alias("letters_before"),
        num(after.rlike(r"[A-Za-z0-9]")).alias("letters_after"),
        num(before.rlike(_FOR)).alias("cue_for"),
        num(before.rlike(_AGAINST)).alias("cue_against"),
    )


def candidates(text: Column) -> Column:
    """All candidates of the loose generators, with features."""

    def of(kind, must, pattern):
        return F.transform(positions(text, pattern, must), lambda x: features(text, KINDS.index(kind), x))

    return F.concat(*[of(*g) for g in LOOSE])


def examples() -> list[tuple[str, int]]:
    """Written examples: a text with one candidate, and whether it is personal data. Made by rule, the same each time."""
    out = []
    cues = ("call ", "tel: ", "phone ", "mobile: ", "contact me at ", "fax ", "reach us on ", "and then ", "we met, ", "")
    against = ("order ", "invoice no ", "ref: ", "serial ", "part ", "ISBN ", "case ", "ticket #", "version ", "code ")
    for i in range(60):
        a, b, c = 200 + (i * 37) % 780, 200 + (i * 53) % 790, 1000 + (i * 1237) % 8999
        for j, shape in enumerate((f"({a}) {b}-{c}", f"{a}-{b}-{c}", f"{a}.{b}.{c}", f"0049 {a} {b} {c}")):
            out.append((f"please {cues[(i + j) % 10]}{shape} today", 1))
            out.append((f"see {against[(i + j) % 10]}{shape} here", 0))
        body = f"{4000 + i}{(i * 7919) % 10**8:08d}{(i * 31) % 1000:03d}"
        total = sum((2 * d - 9 if d > 4 else 2 * d) if k % 2 == 0 else d for k, d in enumerate(int(x) for x in body))
        right = (10 - total % 10) % 10
        for last, yes in ((right, 1), ((right + 1 + i % 8) % 10, 0)):
            d = f"{body}{last}"
            sep = ". -"[i % 3]
            out.append((f"{('card ', 'visa ', 'paid with ')[i % 3] if yes else against[i % 10]}{d[:4]}{sep}{d[4:8]}{sep}{d[8:12]}{sep}{d[12:]} now", yes))
        hexes = [f"{(i * 7 + k * 4099) % 65536:x}" for k in range(8)]
        out.append((f"host {':'.join(hexes)} is up", 1))
        out.append((f"at {i % 24:02d}:{i % 60:02d}:{(i * 3) % 60:02d}:{(i * 7) % 60:02d}:{i % 10:02d} we left", 0))
        out.append((f"mail {'abcdefgh'[i % 8]}{i}.smith (at) example{i} (dot) org soon", 1))
        out.append((f"write to user{i} [at] mail{i}.net", 1))
        out.append((f"it is{i} (at) one.point{i} of the list", 0) if i % 4 == 0 else (f"box{i} [at] site{i} [dot] com", 1))
    return out


def fit(spark: SparkSession) -> tuple[list, dict[int, float]]:
    """Boosted depth-2 trees on the examples, and for each kind the least score that keeps PRECISION on a held-out part."""
    import math

    rows = spark.createDataFrame([(i, t, y) for i, (t, y) in enumerate(examples())], "i int, text string, y int")
    got = rows.select("i", "y", F.explode(candidates(F.col("text"))).alias("c")).select("i", "y", *[F.col(f"c.{f}") for f in FEATURES]).orderBy("i", *FEATURES).collect()
    data = [(r["i"] % 4 == 3, [r[f] for f in FEATURES], r["y"]) for r in got]
    train, held = [(x, y) for h, x, y in data if not h], [(x, y) for h, x, y in data if h]
    score = [0.0] * len(train)
    trees: list = []

    def leaf(part, g, h):
        return RATE * sum(g[i] for i in part) / (sum(h[i] for i in part) + 1.0)

    def split(part, g, h):
        all_g, all_h = sum(g[i] for i in part), sum(h[i] for i in part)
        best = (1e-9, None)
        for f in range(len(FEATURES)):
            sums: dict[int, list[float]] = {}
            for i in part:
                cell = sums.setdefault(train[i][0][f], [0.0, 0.0])
                cell[0] += g[i]
                cell[1] += h[i]
            gl = hl = 0.0
            for v, after in zip(sorted(sums), sorted(sums)[1:], strict=False):
                gl, hl = gl + sums[v][0], hl + sums[v][1]
                gain = gl * gl / (hl + 1) + (all_g - gl) ** 2 / (all_h - hl + 1) - all_g * all_g / (all_h + 1)
                if gain > best[0] + 1e-9:
                    best = (gain, (f, after))
        return best[1]

    for _ in range(ROUNDS):
        p = [1 / (1 + math.exp(-s)) for s in score]
        g, h = [y - q for (_, y), q in zip(train, p, strict=True)], [q * (1 - q) for q in p]

        def grow(part, depth, g=g, h=h):
            cut = split(part, g, h) if depth and len(part) > 4 else None
            if cut is None:
                return round(leaf(part, g, h), 9)
            f, v = cut
            return (f, v, grow([i for i in part if train[i][0][f] < v], depth - 1), grow([i for i in part if train[i][0][f] >= v], depth - 1))

        tree = grow(list(range(len(train))), 2)
        trees.append(tree)
        score = [s + value(tree, x) for s, (x, _) in zip(score, train, strict=True)]
    limits = {}
    for k in range(len(KINDS)):
        own = sorted(((sum(value(t, x) for t in trees), y) for x, y in held if x[0] == k), reverse=True)
        right, best = 0, math.inf
        for n, (s, y) in enumerate(own, 1):
            right += y
            if right / n >= PRECISION and (n == len(own) or own[n][0] < s):  # ties stand or fall together
                best = s
        limits[k] = best - 1e-6
    return trees, limits


def value(tree, x) -> float:
    while isinstance(tree, tuple):
        tree = tree[2] if x[tree[0]] < tree[1] else tree[3]
    return tree


def score_expr(trees: list, c: Column) -> Column:
    def of(t):
        return F.when(c[FEATURES[t[0]]] < t[1], of(t[2])).otherwise(of(t[3])) if isinstance(t, tuple) else F.lit(float(t))

    total = F.lit(0.0)
    for t in trees:
        total = total + of(t)
    return total


def find(docs: DataFrame, text: str = "text", model: tuple[list, dict[int, float]] | None = None) -> DataFrame:
    """docs' columns, then pii_base and pii_spans: arrays of (start, k, end) in order; k numbers KINDS."""
    from pathtable.llm.common import fresh

    trees, limits = model or fit(docs.sparkSession)
    t, cand, base, spans = fresh(docs, "pii_text", "pii_cand", "pii_base", "pii_spans")
    d = docs.withColumn(t, F.coalesce(F.col(f"`{text}`"), F.lit("")))
    d = d.withColumn(base, F.array_sort(F.concat(*[base_spans(F.col(t), k) for k in KINDS]))).withColumn(cand, candidates(F.col(t)))
    least = F.lit(float("inf"))
    passes = lambda c: score_expr(trees, c) >= F.coalesce(*[F.when(c["kind"] == k, F.lit(float(v))) for k, v in limits.items()], least)
    chosen = F.transform(F.filter(F.col(cand), passes), lambda c: F.struct(c["start"].alias("start"), c["kind"].alias("k"), c["end"].alias("end")))
    clear = F.filter(chosen, lambda c: ~F.exists(F.col(base), lambda b: (b["start"] < c["end"]) & (c["start"] < b["end"])))
    d = d.withColumn(spans, F.when(F.size(cand) == 0, F.col(base)).otherwise(F.array_sort(F.array_distinct(F.concat(F.col(base), clear)))))
    return d.drop(t, cand)


def told(spans: Column) -> Column:
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.get(names, x["k"]), x["start"].cast("string"), x["end"].cast("string"))), ",")


def pii_report(docs: DataFrame) -> DataFrame:
    found = find(docs.select("doc_id", "text"))
    b = F.col("pii_base")

    def count(k):
        return F.size(F.filter(b, lambda x: x["k"] == k)).cast("long").alias(f"n_{KINDS[k]}")

    return found.select("doc_id", *[count(k) for k in range(len(KINDS))], F.sha2(told(b).cast("binary"), 256).alias("base_sha256"), told(F.col("pii_spans")).alias("spans"))


def redact(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs with every selected span of its text replaced by the kind's name in angle brackets."""
    found = find(docs, text)
    spans = found.columns[-1]
    names = F.array(*[F.lit(f"<{k}>") for k in KINDS])
    t = F.coalesce(F.col(f"`{text}`"), F.lit(""))
    walk = F.aggregate(
        F.col(spans),
        F.struct(F.lit(0).alias("at"), F.lit("").alias("out")),
        lambda a, x: F.struct(
            F.greatest(a["at"], x["end"]).alias("at"),
            F.when(x["start"] < a["at"], a["out"]).otherwise(F.concat(a["out"], F.substring(t, a["at"] + 1, x["start"] - a["at"]), F.get(names, x["k"]))).alias("out"),
        ),
        lambda a: F.concat(a["out"], F.substring(t, a["at"] + 1, F.length(t))),
    )
    new = F.when(F.col(f"`{text}`").isNull(), F.lit(None).cast("string")).otherwise(walk)
    return found.select(*[new.alias(c) if c == text else F.col(f"`{c}`") for c in docs.columns])
