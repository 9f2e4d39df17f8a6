"""Patterns: text to syntax tree.

A pattern is concatenation, ``|``, ``*`` and groups; ``+ ? {a,b} [class] \\d .`` are
extensions. In token mode every symbol is one letter for a token type, ``<NAME>`` stands for
the letter that a symbol table gives NAME, and ``.`` and blanks only separate tokens.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

#: A tree may grow by repetition to so many symbols.
MOST_SYMBOLS = 2_000
DIGITS = frozenset("0123456789")


class PatternSyntaxError(ValueError):
    pass


@dataclass(frozen=True)
class Symbol:
    """One position: the letters it accepts (None: any) and the one it stands for in a repair."""

    accepts: frozenset[str] | None
    emit: str


@dataclass(frozen=True)
class Sequence:
    parts: tuple


@dataclass(frozen=True)
class Choice:
    parts: tuple


@dataclass(frozen=True)
class Repeat:
    """part any number of times."""

    part: object


EMPTY = Sequence(())


def parse_pattern(text: str, mode: str = "char", names: dict[str, str] | None = None):
    if mode not in ("char", "token"):
        raise ValueError(f"mode is char or token, not {mode!r}")
    return _Parser(text, mode, names or {}).parse()


class _Parser:
    def __init__(self, text: str, mode: str, names: dict[str, str]):
        self.text, self.mode, self.names, self.at = text, mode, names, 0

    def fail(self, why: str):
        raise PatternSyntaxError(f"{why} at {self.at} of {self.text!r}")

    def peek(self) -> str:
        return self.text[self.at : self.at + 1]

    def take(self) -> str:
        if self.at >= len(self.text):
            self.fail("unexpected end")
        self.at += 1
        return self.text[self.at - 1]

    def parse(self):
        tree = self.choice()
        if self.at < len(self.text):
            self.fail(f"unexpected {self.peek()!r}")
        if size(tree) > MOST_SYMBOLS:
            self.fail(f"more than {MOST_SYMBOLS} symbols")
        return tree

    def choice(self):
        parts = [self.sequence()]
        while self.peek() == "|":
            self.at += 1
            parts.append(self.sequence())
        return parts[0] if len(parts) == 1 else Choice(tuple(parts))

    def sequence(self):
        parts = []
        while self.peek() and self.peek() not in "|)":
            if self.mode == "token" and self.peek() in ". ":
                self.at += 1
                continue
            parts.append(self.repeated())
        return parts[0] if len(parts) == 1 else Sequence(tuple(parts))

    def repeated(self):
        part = self.atom()
        while (c := self.peek()) and c in "*+?{":
            self.at += 1
            if c == "*":
                part = Repeat(part)
            elif c == "+":
                part = Sequence((part, Repeat(part)))
            elif c == "?":
                part = Choice((part, EMPTY))
            else:
                m = re.match(r"(\d+)(,(\d*))?\}", self.text[self.at :])
                if not m:
                    self.fail("bad repetition")
                self.at += m.end()
                low = int(m[1])
                high = low if m[2] is None else int(m[3]) if m[3] else None
                if high is not None and (high < low or high > MOST_SYMBOLS):
                    self.fail("bad repetition")
                rest = (Repeat(part),) if high is None else (Choice((part, EMPTY)),) * (high - low)
                part = Sequence((part,) * low + rest)
        return part

    def atom(self):
        c = self.take()
        if c == "(":
            if self.peek() == "?":
                self.fail("only plain groups are known")
            tree = self.choice()
            if self.peek() != ")":
                self.fail("missing )")
            self.at += 1
            return tree
        if c in "*+?{)]}^$" and self.mode == "char" or c in "*+?)":
            self.fail(f"unexpected {c!r}")
        if c == "[" and self.mode == "char":
            return self.letters()
        if c == "\\":
            return self.escaped()
        if c == "." and self.mode == "char":
            return Symbol(None, "?")
        if c == "<" and self.mode == "token":
            name, found, _ = self.text[self.at :].partition(">")
            if not found or name not in self.names:
                self.fail(f"unknown token {name!r}")
            self.at += len(name) + 1
            c = self.names[name]
        return Symbol(frozenset(c), c)

    def escaped(self):
        c = self.take()
        if c == "d":
            return Symbol(DIGITS, "0")
        if c.isalnum():
            self.fail(f"unknown escape \\{c}")
        return Symbol(frozenset(c), c)

    def letters(self):
        if self.peek() == "^":
            self.fail("negated classes are not known")
        found: set[str] = set()
        while (c := self.take()) != "]":
            if c == "\\":
                own = self.escaped()
                found |= own.accepts
                continue
            if self.peek() == "-" and self.text[self.at + 1 : self.at + 2] not in ("]", ""):
                self.at += 1
                last = self.take()
                if last < c:
                    self.fail("bad range")
                found |= {chr(k) for k in range(ord(c), ord(last) + 1)}
            else:
                found.add(c)
        if not found:
            self.fail("empty class")
        return Symbol(frozenset(found), min(found))


def size(tree) -> int:
    """Symbols of a tree."""
    if isinstance(tree, Symbol):
        return 1
    if isinstance(tree, Repeat):
        return size(tree.part)
    return sum(map(size, tree.parts))


def unrolled(tree, least: int):
    """The same pattern with at least so many turns of every closure: short losses inside one become visible."""
    if isinstance(tree, Symbol):
        return tree
    if isinstance(tree, Repeat):
        part = unrolled(tree.part, least)
        return Sequence((part,) * least + (Repeat(part),))
    return type(tree)(tuple(unrolled(p, least) for p in tree.parts))


def to_regex(tree) -> str:
    """The pattern as a regular expression of Java and RE2, without anchors."""
    if isinstance(tree, Symbol):
        if tree.accepts is None:
            return r"[\s\S]"
        letters = [re.escape(c) if not c.isalnum() else c for c in sorted(tree.accepts)]
        return letters[0] if len(letters) == 1 else f"[{''.join(letters)}]"
    if isinstance(tree, Repeat):
        return f"(?:{to_regex(tree.part)})*"
    if isinstance(tree, Choice):
        return f"(?:{'|'.join(map(to_regex, tree.parts))})"
    return "".join(map(to_regex, tree.parts))
