"""Small tree patterns: parsing, decomposition into edges, and matching by structural joins that are stitched together."""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import REGION
from ..operators.chains import chain_pairs
from ..operators.joins import structural_join
from ..operators.window_joins import count_descendants, semi_anc, semi_desc


@dataclass
class Step:
    """A node of a pattern: its tag (or *), tests on itself, branches, and the edge to the node above."""

    tag: str
    edge: str | None = None
    value: str | None = None
    attrs: dict[str, str] = field(default_factory=dict)
    branches: list[Step] = field(default_factory=list)
    next: Step | None = None

    def label(self) -> str:
        return self.tag if self.value is None else f"{self.tag}={self.value!r}"


_LEX = re.compile(r"\s*(//|/|\[|\]|@|=|\*|\.|(?i:and)\b|'[^']*'|\"[^\"]*\"|[\w:-]+)")


def parse(text: str) -> Step:
    """A step path with / and //, branches in brackets, '.' or a branch compared with a quoted value, @attribute tests."""
    tokens, at = [], 0
    while at < len(text.rstrip()):
        m = _LEX.match(text, at)
        if not m:
            raise ValueError(f"cannot read {text[at:]!r}")
        tokens.append(m[1])
        at = m.end()
    tokens.append(None)
    pos = 0

    def peek():
        return tokens[pos]

    def take(want: str | None = None) -> str:
        nonlocal pos
        t = tokens[pos]
        if t is None or want is not None and t != want:
            raise ValueError(f"expected {want or 'more'} in {text!r}, found {t!r}")
        pos += 1
        return t

    def quoted() -> str:
        t = take()
        if t[0] not in "'\"":
            raise ValueError(f"expected a quoted value in {text!r}")
        return t[1:-1]

    def test(step: Step) -> None:
        if peek() == ".":
            take()
            take("=")
            step.value = quoted()
        elif peek() == "@":
            take()
            name = take()
            take("=")
            step.attrs[name] = quoted()
        else:
            edge = "descendant" if peek() == "//" else "child"
            if peek() in ("/", "//"):
                take()
            branch = path(edge)
            if peek() == "=":
                take()
                last = branch
                while last.next:
                    last = last.next
                last.value = quoted()
            step.branches.append(branch)

    def path(edge: str | None) -> Step:
        name = take()
        if not re.fullmatch(r"[\w:-]+|\*", name):
            raise ValueError(f"expected a tag in {text!r}, found {name!r}")
        step = Step(name, edge)
        while peek() == "[":
            take()
            test(step)
            while peek() is not None and peek().lower() == "and":
                take()
                test(step)
            take("]")
        if peek() in ("/", "//"):
            step.next = path("descendant" if take() == "//" else "child")
        return step

    out = path(None)
    if peek() is not None:
        raise ValueError(f"left over in {text!r}: {peek()!r}")
    return out


def edges(step: Step) -> list[tuple[str, str, str]]:
    """The binary edges (upper, lower, axis) of a pattern; a value is a string node under its element."""
    out = [(step.tag, repr(step.value), "child")] if step.value is not None else []
    for below in [*step.branches, *([step.next] if step.next else [])]:
        out += [(step.label(), below.label(), below.edge), *edges(below)]
    return out


def candidates(nodes: DataFrame, predicate: Column | str) -> DataFrame:
    """A region list: the nodes that a predicate on tag, text or attributes chooses."""
    return nodes.where(predicate).select(*REGION)


def _list(nodes: DataFrame, step: Step) -> DataFrame:
    """Candidates of a step with its own tests and branches; branches only filter, so they are existence tests."""
    test = F.col("kind") == "elem" if step.tag == "*" else F.col("tag") == step.tag
    for name, value in step.attrs.items():
        test = test & (F.element_at("attrs", name) == value)
    out = candidates(nodes, test)
    if step.value is not None:
        out = semi_anc(out, candidates(nodes, (F.col("kind") == "text") & (F.col("text") == step.value)), "child")
    for branch in step.branches:
        out = semi_anc(out, _chain_heads(nodes, branch), branch.edge)
    return out


def _chain_heads(nodes: DataFrame, step: Step) -> DataFrame:
    """Candidates of a step under which the rest of its path exists."""
    out = _list(nodes, step)
    return semi_anc(out, _chain_heads(nodes, step.next), step.next.edge) if step.next else out


def choose_order(steps: list[tuple[Step, DataFrame]]) -> str:
    """D2 or A2 by the pairs that the first join of each makes, counted without building them."""
    if len(steps) < 3:
        return "D2"

    def pairs(i: int) -> int:
        a, d = steps[i][1], steps[i + 1][1]
        if steps[i + 1][0].edge == "child":
            return semi_desc(a, d, "child").count()
        return count_descendants(a, d).agg(F.sum("n")).first()[0] or 0

    return "A2" if pairs(len(steps) - 2) < pairs(0) else "D2"


def match(nodes: DataFrame, pattern: Step | str, strategy: str = "stitch", algorithm: str = "auto") -> DataFrame:
    """(doc, n0, n1, ...): starts of the nodes on the main path of every match.

    stitch: pairs of each edge, joined on the shared node. A2: joins from the last edge up, each with an ancestor-ordered
    stack; D2: from the first edge down, each with a descendant-ordered stack; the whole chain takes one exchange.
    algorithm="sweep" takes the sweeps of the same orders instead. auto: A2 or D2, whichever makes fewer pairs on the way.
    """
    first = parse(pattern) if isinstance(pattern, str) else pattern
    steps = []
    step = first
    while step:
        steps.append((step, _list(nodes, step)))
        step = step.next
    if len(steps) == 1:
        return steps[0][1].select("doc", F.col("s").alias("n0"))
    if strategy == "stitch":
        out = None
        for i in range(len(steps) - 1):
            pairs = structural_join(steps[i][1], steps[i + 1][1], axis=steps[i + 1][0].edge, algorithm=algorithm)
            pairs = pairs.select("doc", F.col("a_s").alias(f"n{i}"), F.col("d_s").alias(f"n{i + 1}"))
            out = pairs if out is None else out.join(pairs, ["doc", f"n{i}"])
        return out.select("doc", *[f"n{i}" for i in range(len(steps))])
    family = "sweep" if algorithm == "sweep" else "stack"
    if strategy == "auto":
        strategy = choose_order(steps)
    if strategy in ("A2", "D2"):
        return chain_pairs([x for _, x in steps], [x.edge for x, _ in steps[1:]], strategy, family)
    raise ValueError(f"strategy {strategy!r}")
