"""Keyed one-way codes of identity values, and their deliberately shortened forms.

Everything is an expression of built-in functions, so codes are computed inside
whole-stage code generation, once per person and never per event.
"""

from __future__ import annotations

import hashlib
import secrets
from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F

BLOCK = 64
PREFIX_BITS = 60


@dataclass(frozen=True)
class QueryKey:
    """The secret of one query.  Sites hold it, the mediator never does; it is never printed."""

    query_id: str
    _secret: bytes = field(repr=False)

    @classmethod
    def fresh(cls, query_id: str) -> QueryKey:
        return cls(query_id, secrets.token_bytes(32))

    def pads(self) -> tuple[bytes, bytes]:
        """Inner and outer pad of the keyed hash; a key longer than a block is hashed first."""
        k = self._secret if len(self._secret) <= BLOCK else hashlib.sha256(self._secret).digest()
        k = k.ljust(BLOCK, b"\0")
        return bytes(b ^ 0x36 for b in k), bytes(b ^ 0x5C for b in k)


#: The fixed key of tests and oracle comparisons.
TEST_KEY = QueryKey("test", b"query-key-42")


def message(*parts: Column) -> Column:
    """Parts joined with length prefixes; null if any part is null or empty."""
    texts = [F.nullif(p.cast("string"), F.lit("")) for p in parts]
    return F.concat(*[x for t in texts for x in (F.length(t).cast("string"), F.lit(":"), t)])


def hmac_code(text: Column, key: QueryKey) -> Column:
    """HMAC-SHA-256 of a string, 32 bytes; null stays null."""
    inner, outer = (F.lit(p) for p in key.pads())
    return F.unhex(F.sha2(F.concat(outer, F.unhex(F.sha2(F.concat(inner, F.encode(text, "UTF-8")), 256))), 256))


def plain_hash(text: Column) -> Column:
    """Unkeyed hash: anyone can test a guess against it."""
    return F.unhex(F.sha2(F.encode(text, "UTF-8"), 256))


def prefix(code: Column) -> Column:
    """The leading 60 bits as a long."""
    return F.conv(F.substring(F.hex(code), 1, 15), 16, 10).cast("long")


def short_code(code: Column, bits: int, where: str = "leading") -> Column:
    """``bits`` leading or trailing bits of a code; leading ones nest, so a narrow code folds a wide one."""
    if not 1 <= bits <= PREFIX_BITS:
        raise ValueError(f"1 to {PREFIX_BITS} bits, not {bits}")
    if where == "leading":
        return F.shiftrightunsigned(prefix(code), PREFIX_BITS - bits)
    tail = F.conv(F.substring(F.hex(code), -15, 15), 16, 10).cast("long")
    return tail.bitwiseAND(F.lit((1 << bits) - 1))


def ranged_code(code: Column, n: int) -> Column:
    """A code in 0..n-1 for any n; its bias is at most n / 2**60."""
    return F.pmod(prefix(code), F.lit(n))
