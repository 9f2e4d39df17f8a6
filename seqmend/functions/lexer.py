"""Lexer: raw records to tokens, in the JVM. A piece of no known type becomes an unrecognised token."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Symbol of a piece that is of no type; no pattern accepts it.
UNKNOWN = "?"
TOKENS = "array<struct<sym:string,text:string>>"


@dataclass(frozen=True)
class TokenType:
    """A type of token: its letter in the pattern, its name, and what its texts are like.

    values: its closed set (None: open). shape: a regular expression of its texts.
    after, before: a piece that must stand earlier, or must not have stood yet: types with the
    same texts are told apart by their place in the record.
    """

    letter: str
    name: str
    values: tuple[str, ...] | None = None
    shape: str | None = None
    after: str | None = None
    before: str | None = None

    def __post_init__(self):
        if len(self.letter) != 1 or self.letter == UNKNOWN:
            raise ValueError(f"a token's letter is one character and not {UNKNOWN!r}")


def lex(col: Column | str, types: list[TokenType], separator: str = " +") -> Column:
    """The tokens of a record, cut at a regular expression: array of (sym, text); the first type that fits counts."""
    col = F.col(col) if isinstance(col, str) else col
    pieces = F.filter(F.split(col, separator), lambda p: p != "")

    def tokens(pieces: Column) -> Column:
        def token(piece: Column, at: Column) -> Column:
            sym = F.lit(UNKNOWN)
            for t in reversed(types):
                fits = piece.isin(list(t.values)) if t.values is not None else piece.rlike(f"^(?:{t.shape})\\z") if t.shape else F.lit(True)
                if t.after is not None:
                    place = F.array_position(pieces, t.after)
                    fits = fits & (place > 0) & (at >= place)
                if t.before is not None:
                    place = F.array_position(pieces, t.before)
                    fits = fits & ((place == 0) | (at < place))
                sym = F.when(fits, t.letter).otherwise(sym)
            return F.struct(sym.alias("sym"), piece.alias("text"))

        return F.transform(pieces, token)

    # the pieces are worked out once for all look-backs
    return F.when(col.isNotNull(), F.transform(F.array(pieces), tokens)[0])


def encoded(tokens: Column | str) -> Column:
    """One letter for each token: what structural repair works on."""
    tokens = F.col(tokens) if isinstance(tokens, str) else tokens
    return F.array_join(F.transform(tokens, lambda t: t["sym"]), "")


def rendered(tokens: Column | str, separator: str = " ", types: list[TokenType] | None = None) -> Column:
    """The record's text; a token without a text, whose value is open, shows as <name>."""
    tokens = F.col(tokens) if isinstance(tokens, str) else tokens

    def text(t: Column) -> Column:
        blank = F.lit("<?>")
        for k in types or []:
            blank = F.when(t["sym"] == k.letter, f"<{k.name}>").otherwise(blank)
        return F.coalesce(t["text"], blank)

    return F.array_join(F.transform(tokens, text), separator)
