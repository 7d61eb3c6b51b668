"""Packet predicates: a subset of the public capture-filter language, compiled to a Column.

primitives: ``[src|dst] host A``, ``[src|dst] net A/len``, ``[src|dst] port N``, ``[src|dst] portrange A-B``,
``tcp[tcpflags] & (names) != 0`` (or ``== N``), ``less N``, ``greater N``, ``tcp``; joined by and, or, not, parentheses.
Addresses and ports are those of the packet on the wire, so its direction decides which side is the source.
"""

from __future__ import annotations

import ipaddress
import re
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

FLAG_NAMES = {"tcp-fin": 1, "tcp-syn": 2, "tcp-rst": 4, "tcp-push": 8, "tcp-ack": 16, "tcp-urg": 32}
TOKEN = re.compile(r"\s*(tcp\[tcpflags\]|\(|\)|&&|\|\||!=|==|=|!|&|\||[A-Za-z0-9./:-]+)")


class FilterError(ValueError):
    """A predicate that can't be read."""


def _side(field: str, side: str | None, make) -> Column:
    """A test on the wire's source, its destination, or either."""
    up = F.col("dir") == "U"
    source = F.when(up, F.col(f"src_{field}")).otherwise(F.col(f"dst_{field}"))
    target = F.when(up, F.col(f"dst_{field}")).otherwise(F.col(f"src_{field}"))
    return {"src": make(source), "dst": make(target), None: make(source) | make(target)}[side]


class Parser:
    def __init__(self, text: str):
        self.tokens, at = [], 0
        while at < len(text.rstrip()):
            m = TOKEN.match(text, at)
            if not m:
                raise FilterError(f"unreadable at {text[at:]!r}")
            self.tokens.append(m[1])
            at = m.end()
        self.at = 0

    def peek(self) -> str | None:
        return self.tokens[self.at] if self.at < len(self.tokens) else None

    def take(self, *expected: str) -> str:
        token = self.peek()
        if token is None or expected and token not in expected:
            raise FilterError(f"{token!r} where {' or '.join(expected) or 'more'} is needed")
        self.at += 1
        return token

    def parse(self) -> Column:
        out = self.any_of()
        if self.peek() is not None:
            raise FilterError(f"{self.peek()!r} is left over")
        return out

    def any_of(self) -> Column:
        parts = [self.all_of()]
        while self.peek() in ("or", "||"):
            self.take()
            parts.append(self.all_of())
        return reduce(Column.__or__, parts)

    def all_of(self) -> Column:
        parts = [self.one()]
        while self.peek() in ("and", "&&"):
            self.take()
            parts.append(self.one())
        return reduce(Column.__and__, parts)

    def one(self) -> Column:
        token = self.take()
        if token in ("not", "!"):
            return ~self.one()
        if token == "(":
            inner = self.any_of()
            self.take(")")
            return inner
        if token == "tcp":
            return F.lit(True)
        if token == "tcp[tcpflags]":
            return self.flags()
        if token in ("less", "greater"):
            size = self.number()
            return F.col("wire_len") <= size if token == "less" else F.col("wire_len") >= size
        side = None
        if token in ("src", "dst"):
            side, token = token, self.take()
        if token == "host":
            value = int(ipaddress.IPv4Address(self.take()))
            return _side("ip", side, lambda c: c == value)
        if token == "net":
            net = ipaddress.IPv4Network(self.take(), strict=False)
            return _side("ip", side, lambda c: c.between(int(net.network_address), int(net.broadcast_address)))
        if token == "port":
            value = self.number()
            return _side("port", side, lambda c: c == value)
        if token == "portrange":
            low, _, high = self.take().partition("-")
            return _side("port", side, lambda c: c.between(int(low), int(high)))
        raise FilterError(f"unknown primitive {token!r}")

    def number(self) -> int:
        token = self.take()
        if not token.isdigit():
            raise FilterError(f"{token!r} where a number is needed")
        return int(token)

    def mask(self) -> int:
        if self.peek() == "(":
            self.take()
            value = self.mask()
            self.take(")")
        else:
            token = self.take()
            value = int(token) if token.isdigit() else FLAG_NAMES.get(token, -1)
            if value < 0:
                raise FilterError(f"unknown flag {token!r}")
        while self.peek() == "|":
            self.take()
            value |= self.mask()
        return value

    def flags(self) -> Column:
        value = F.col("flags")
        if self.peek() == "&":
            self.take()
            value = value.bitwiseAND(F.lit(self.mask()))
        sign = self.take("!=", "==", "=")
        other = self.mask()
        return value != other if sign == "!=" else value == other


def compile(text: str | None) -> Column:
    """The predicate as a Column over packets; None or blank: every packet."""
    return F.lit(True) if not text or not text.strip() else Parser(text).parse()
