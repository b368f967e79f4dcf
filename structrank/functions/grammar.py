"""Path expressions as text: parse, write, and split branching ones into linear ones. Runs on the driver, on single queries."""

from __future__ import annotations

import re

_STEP = re.compile(r"(//?)([\w*.:-]+)")


def parse(text: str) -> list[tuple[str, str]]:
    """Steps of a linear path expression; it may begin anywhere, so its first axis becomes ``//``. Predicates are refused."""
    text = text.strip()
    if not text.startswith("/"):
        text = "//" + text
    steps, at = [], 0
    while at < len(text):
        m = _STEP.match(text, at)
        if not m or (m[2] != "*" and "*" in m[2]):
            raise ValueError(f"not a path expression of /, // and *: {text!r}")
        steps.append((m[1], m[2]))
        at = m.end()
    if not steps:
        raise ValueError("empty path expression")
    return [("//", steps[0][1]), *steps[1:]]


def write(steps: list[tuple[str, str]]) -> str:
    return "".join(a + t for a, t in steps)


def split_twig(text: str) -> list[str]:
    """The root-to-leaf path expressions of a branching pattern: ``//a[b//c][d]/e`` is ``//a/b//c``, ``//a/d`` and ``//a/e``."""

    def walk(rest: str, prefix: str) -> list[str]:
        m = re.match(r"(?:(//?)([\w*.:-]+))", rest)
        if not m:
            raise ValueError(f"not a branching path expression: {text!r}")
        here, rest, out = prefix + m[0], rest[m.end() :], []
        while rest.startswith("["):
            depth, end = 0, 0
            for end, c in enumerate(rest):
                depth += (c == "[") - (c == "]")
                if not depth:
                    break
            if depth:
                raise ValueError(f"unbalanced brackets: {text!r}")
            inner = rest[1:end]
            out += walk(inner if inner.startswith("/") else "/" + inner, here)
            rest = rest[end + 1 :]
        if rest:
            out += walk(rest, here)
        return out or [here]

    text = text.strip()
    return [write(parse(p)) for p in walk(text if text.startswith("/") else "//" + text, "")]
