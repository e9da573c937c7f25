"""Query trees and their parser."""

from __future__ import annotations

import re
from dataclasses import dataclass


@dataclass(frozen=True)
class Term:
    word: str


@dataclass(frozen=True)
class And:
    parts: tuple


@dataclass(frozen=True)
class Or:
    parts: tuple


@dataclass(frozen=True)
class Not:
    part: object


@dataclass(frozen=True)
class Phrase:
    words: tuple[str, ...]


@dataclass(frozen=True)
class Near:
    a: str
    b: str
    k: int
    ordered: bool = False


@dataclass(frozen=True)
class Pattern:
    kind: str  # prefix, substring, regex or stem
    arg: str


_LEX = re.compile(r'\s*("(?P<phrase>[^"]*)"|(?P<op>[()]|(?:AND|OR|NOT|NEAR/\d+)(?![^\s()"]))|(?P<pattern>[^\s()"]+\*)|(?P<word>[^\s()"]+))')


def quoted(word: str) -> str:
    """A word as a query names it: one that is an operator's name stands as a sequence of one word."""
    return f'"{word}"' if word in ("AND", "OR", "NOT") else word


def parse_query(text: str):
    """A tree from words, AND, OR, NOT, brackets, "word sequences", NEAR/k and prefix*; words side by side are joined by AND."""
    items, at = [], 0
    while at < len(text.rstrip()):
        m = _LEX.match(text, at)
        if m is None:
            raise ValueError(f"cannot read the query at {text[at:]!r}")
        items.append(("phrase", m["phrase"]) if m["phrase"] is not None else ("op", m["op"]) if m["op"] else ("pattern", m["pattern"][:-1]) if m["pattern"] else ("word", m["word"]))
        at = m.end()
    tree, rest = _either(items)
    if rest or tree is None:
        raise ValueError(f"cannot read the query from {rest[:1]}")
    return tree


def _either(items: list) -> tuple:
    left, items = _both(items)
    parts = [left]
    while items and items[0] == ("op", "OR"):
        right, items = _both(items[1:])
        parts.append(right)
    return (left if len(parts) == 1 else Or(tuple(parts))), items


def _both(items: list) -> tuple:
    parts = []
    while items and items[0] not in (("op", "OR"), ("op", ")")):
        if items[0] == ("op", "AND"):
            items = items[1:]
        one, items = _unit(items)
        parts.append(one)
    if not parts:
        raise ValueError("a part of the query is empty")
    return (parts[0] if len(parts) == 1 else And(tuple(parts))), items


def _unit(items: list) -> tuple:
    (kind, value), rest = items[0], items[1:]
    if (kind, value) == ("op", "NOT"):
        inner, rest = _unit(rest)
        return Not(inner), rest
    if (kind, value) == ("op", "("):
        inner, rest = _either(rest)
        if not rest or rest[0] != ("op", ")"):
            raise ValueError("a bracket is open")
        return inner, rest[1:]
    if kind == "phrase":
        return Phrase(tuple(value.split())), rest
    if kind == "pattern":
        return Pattern("prefix", value), rest
    if kind == "word":
        if len(rest) > 1 and rest[0][0] == "op" and rest[0][1].startswith("NEAR/") and rest[1][0] == "word":
            return Near(value, rest[1][1], int(rest[0][1][5:])), rest[2:]
        return Term(value), rest
    raise ValueError(f"{value!r} stands where a word should")
