"""Keyed, repeatable uniforms.

A retried task must not draw anew: a second, independent response would be a
second release.  So every random number is a hash of key, tag and ids.
"""

from __future__ import annotations

import hashlib
import hmac
import secrets
from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

#: 52 bits fill the mantissa of a double.
SPAN = float(1 << 52)


@dataclass(frozen=True)
class Prf:
    """``md5`` can be repeated by any SQL engine, ``xxhash64`` is the fast one, ``secure`` has a random key that goes to the tasks alone, not into plans or logs."""

    seed: int = 7
    backend: str = "md5"
    key: str = field(default_factory=lambda: secrets.token_hex(32), repr=False, compare=False)

    def uniform(self, tag: str, *ids: Column | str) -> Column:
        """In [0, 1), fixed by tag and ids."""
        cols = [F.col(c) if isinstance(c, str) else c for c in ids]
        if self.backend == "xxhash64":
            bits = F.shiftrightunsigned(F.xxhash64(F.lit(self.seed), F.lit(tag), *cols), 12)
            return bits.cast("double") / SPAN
        parts = F.concat_ws("|", F.lit(str(self.seed)), F.lit(tag), *[c.cast("string") for c in cols])
        if self.backend == "secure":
            return _keyed(self.key)(parts)
        if self.backend == "md5":
            text = F.md5(parts)
        else:
            raise ValueError(f"no such backend: {self.backend}")
        return F.conv(F.substring(text, 1, 13), 16, 10).cast("double") / SPAN

    def below(self, limit: Column, tag: str, *ids: Column | str) -> Column:
        """Whether the uniform is below the limit; hex digits of one length are compared as they are, which spares their conversion."""
        if self.backend != "md5":
            return self.uniform(tag, *ids) < limit
        cols = [F.col(c) if isinstance(c, str) else c for c in ids]
        digits = F.substring(F.md5(F.concat_ws("|", F.lit(str(self.seed)), F.lit(tag), *[c.cast("string") for c in cols])), 1, 13)
        return (limit >= 1.0) | (digits < F.lpad(F.lower(F.hex(F.ceil(limit * SPAN).cast("long"))), 13, "0"))

    def words(self, tag: str, *ids: object) -> list[int]:
        """Two 64-bit numbers that seed a generator, fixed by tag and ids; with the secure backend also by the key."""
        text = "|".join(map(str, (self.seed, tag, *ids))).encode()
        key = self.key.encode() if self.backend == "secure" else b""
        raw = hmac.digest(key, text, "sha256")
        return [int.from_bytes(raw[:8], "little"), int.from_bytes(raw[8:16], "little")]


def _keyed(key: str):
    """A function of texts to [0, 1): the first 52 bits of their keyed hash.  The key is in the function and in no plan."""
    secret = key.encode()

    @F.pandas_udf("double")
    def draw(texts: pd.Series) -> pd.Series:
        return texts.map(lambda t: (int.from_bytes(hmac.digest(secret, t.encode(), hashlib.sha256)[:7], "big") >> 4) / SPAN).astype("float64")

    return draw
