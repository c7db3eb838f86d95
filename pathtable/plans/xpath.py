"""Location paths: text to steps, steps to fragments, fragments to path patterns and dictionary pairs."""

from __future__ import annotations

import re
from dataclasses import dataclass

from pathtable.sources.catalog import Catalog

DOWN = {"child", "descendant", "descendant-or-self", "self"}
UP = {"parent", "ancestor", "ancestor-or-self"}
ORDER = {"following", "preceding", "following-sibling", "preceding-sibling"}


@dataclass(frozen=True)
class Step:
    axis: str
    test: str
    preds: tuple = ()


@dataclass(frozen=True)
class Path:
    steps: tuple[Step, ...]
    absolute: bool = True


@dataclass(frozen=True)
class Compare:
    """path op literal; op None asks for existence."""

    path: Path
    op: str | None = None
    value: str | float | None = None


@dataclass(frozen=True)
class Bool:
    op: str  # and, or, not
    args: tuple


@dataclass(frozen=True)
class Fragment:
    """A run of steps of one direction; only its last step has predicates."""

    kind: str  # down, up, or an order axis
    steps: tuple[Step, ...]

    @property
    def preds(self) -> tuple:
        return self.steps[-1].preds


_TOKEN = re.compile(r"\s*(//|/|::|\.\.|\.|@|\[|\]|\(|\)|<=|>=|!=|=|<|>|'[^']*'|\"[^\"]*\"|\d+(?:\.\d+)?|[A-Za-z_][\w.-]*|\*)")


class _Reader:
    def __init__(self, text: str):
        self.text, self.tokens, at = text, [], 0
        text = text.rstrip()
        while at < len(text):
            m = _TOKEN.match(text, at)
            if not m:
                raise ValueError(f"cannot read {text[at:]!r} in {text!r}")
            self.tokens.append(m[1])
            at = m.end()
        self.at = 0

    def peek(self, k: int = 0) -> str | None:
        return self.tokens[self.at + k] if self.at + k < len(self.tokens) else None

    def take(self, want: str | None = None) -> str:
        t = self.peek()
        if t is None or (want is not None and t != want):
            raise ValueError(f"expected {want or 'more'} in {self.text!r}, found {t!r}")
        self.at += 1
        return t

    def path(self) -> Path:
        steps, absolute, deep = [], self.peek() in ("/", "//"), False
        if absolute:
            deep = self.take() == "//"
        while True:
            steps.append(self.step(deep))
            if self.peek() not in ("/", "//"):
                return Path(tuple(steps), absolute)
            deep = self.take() == "//"

    def step(self, deep: bool) -> Step:
        axis = "child"
        if self.peek() == "..":
            self.take()
            return Step("parent", "*")
        if self.peek() == ".":
            self.take()
            return Step("descendant-or-self" if deep else "self", "*")
        if self.peek() == "@":
            self.take()
            if deep:
                raise ValueError("an attribute step needs an element step before it")
            return Step("attribute", self.take())
        if self.peek(1) == "::":
            axis = self.take()
            self.take("::")
            if axis not in DOWN | UP | ORDER | {"attribute"}:
                raise ValueError(f"axis {axis} is not supported")
        test = self.take()
        if test in ("node", "text") and self.peek() == "(":
            self.take("(")
            self.take(")")
            test, axis = ("*", axis) if test == "node" else ("text", "text")
        elif not re.fullmatch(r"\*|[A-Za-z_][\w.-]*", test):
            raise ValueError(f"{test!r} is no name in {self.text!r}")
        if deep:
            if axis not in ("child", "descendant", "descendant-or-self"):
                raise ValueError(f"// before {axis} is not supported")
            axis = "descendant" if axis in ("child", "descendant") else axis
        preds = []
        while self.peek() == "[":
            self.take()
            preds.append(self.either())
            self.take("]")
        return Step(axis, test, tuple(preds))

    def either(self):
        out = [self.both()]
        while self.peek() == "or":
            self.take()
            out.append(self.both())
        return out[0] if len(out) == 1 else Bool("or", tuple(out))

    def both(self):
        out = [self.one()]
        while self.peek() == "and":
            self.take()
            out.append(self.one())
        return out[0] if len(out) == 1 else Bool("and", tuple(out))

    def one(self):
        if self.peek() == "not" and self.peek(1) == "(":
            self.take()
            self.take("(")
            x = self.either()
            self.take(")")
            return Bool("not", (x,))
        if self.peek() == "(":
            self.take()
            x = self.either()
            self.take(")")
            return x
        p = self.path()
        if p.absolute:
            raise ValueError("a predicate's path starts at its context")
        if self.peek() in ("=", "!=", "<", "<=", ">", ">="):
            op, v = self.take(), self.take()
            return Compare(p, op, v[1:-1] if v[0] in "'\"" else float(v))
        return Compare(p)


def parse(text: str) -> Path:
    r = _Reader(text)
    p = r.path()
    if r.peek() is not None:
        raise ValueError(f"{r.peek()!r} is left over in {text!r}")
    return p


def kind(axis: str) -> str:
    return "down" if axis in DOWN else "up" if axis in UP else axis


def split(steps: tuple[Step, ...]) -> list[Fragment]:
    """Cut after a step with predicates, where the direction turns, and around every order-axis step."""
    out: list[list[Step]] = []
    for s in steps:
        if out and kind(s.axis) == kind(out[-1][-1].axis) and kind(s.axis) in ("down", "up") and not out[-1][-1].preds:
            out[-1].append(s)
        else:
            out.append([s])
    return [Fragment(kind(x[0].axis), tuple(x)) for x in out]


def pattern(steps: tuple[Step, ...]) -> str:
    """Regular expression of child and descendant steps over a path, or over its remainder below a context."""
    tag = lambda t: "[^/]+" if t == "*" else re.escape(t)
    return "".join(("(?:/[^/]+)*/" if s.axis == "descendant" else "/") + tag(s.test) for s in steps)


def step_pairs(cat: Catalog, start: int | None, step: Step) -> set[int]:
    """Path ids one vertical step away from a path; start None is the node above the root."""
    fits = lambda i: step.test == "*" or cat.rows[i].tag == step.test
    if start is None:
        if step.axis in ("self", *UP):
            return set()
        return {i for i in cat.kids.get(None, ()) if fits(i)} if step.axis == "child" else set(cat.below(None, step.test))
    if step.axis in UP:
        up = cat.ancestors(start)
        got = up[:1] if step.axis == "parent" else up if step.axis == "ancestor" else [start, *up]
        return {i for i in got if fits(i)}
    own = {start} if step.axis in ("self", "descendant-or-self") and fits(start) else set()
    if step.axis == "self":
        return own
    return own | ({i for i in cat.kids.get(start, ()) if fits(i)} if step.axis == "child" else set(cat.below(start, step.test)))


def fragment_pairs(cat: Catalog, starts: set[int | None], f: Fragment) -> set[tuple[int | None, int]]:
    """(context path, result path) pairs of a vertical fragment. Every inner step's node exists: it is an ancestor of the lower end."""
    out = set()
    for a in starts:
        now = {a}
        for s in f.steps:
            now = {j for i in now for j in step_pairs(cat, i, s)}
        out |= {(a, d) for d in now}
    return out
