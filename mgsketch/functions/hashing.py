"""Hash families, as Spark columns and as the same expressions in DuckDB's SQL.

``md5`` gives the same 60-bit values in both engines, so a whole sketch can be rebuilt by an oracle; ``xx`` is the production family:
one call of the 64-bit hash, no string. A value is hashed once: where many hash functions are wanted, ``hashes`` derives them from the halves of that one
hash by linear polynomials, which costs a few integer operations each. Polynomials also serve where two- or four-wise independence is all that is needed.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

#: A Mersenne prime below 2^31, so that products stay below 2^62; bits of a portable hash; the top bit a bitmap uses.
PRIME = 2147483647
BITS = 60
TOP = 59


def _col(c: str | Column) -> Column:
    return F.col(c) if isinstance(c, str) else c


def h60(seed: str | int, *cols: str | Column, family: str = "md5") -> Column:
    """A hash of the columns in [0, 2^60)."""
    if family == "xx":
        return F.shiftrightunsigned(F.xxhash64(F.lit(str(seed)), *[_col(c) for c in cols]), 4)
    joined = F.concat_ws("|", F.lit(str(seed)), *[_col(c).cast("string") for c in cols])
    return F.conv(F.substring(F.md5(joined.cast("binary")), 1, 15), 16, 10).cast("long")


def h60_sql(seed: str | int, *cols: str) -> str:
    return f"('0x' || substr(md5(concat_ws('|', '{seed}', {', '.join(cols)})), 1, 15))::BIGINT"


def h60_local(seed: str | int, *values) -> int:
    """The portable hash of plain values."""
    return int(hashlib.md5("|".join(map(str, (seed, *values))).encode()).hexdigest()[:15], 16)


_LOW = (1 << 30) - 1
_TOP_BITS = (1 << 29) - 1


def _sixes(seed: str | int, n: int) -> list[list[int]]:
    """For each of n functions the coefficients of its low 31 bits and of its upper 29: of the halves of the value's hash, and a constant."""
    return [coefficients(f"{seed}{i}/hash", 5) for i in range(n)]


def hashes(seed: str | int, n: int, *cols: str | Column, family: str = "md5", base: Column | None = None) -> list[Column]:
    """n hashes of the columns in [0, 2^60), all from one (``base``, if it is at hand); the first ones do not depend on n."""
    h = h60(seed, *cols, family=family) if base is None else base
    lo, hi = h.bitwiseAND(F.lit(_LOW).cast("long")), F.shiftright(h, 30)
    k = lambda x: F.lit(x).cast("long")
    out = []
    for a, b, c, d, e, f in _sixes(seed, n):
        upper = ((lo * k(d) + hi * k(e) + k(f)) % PRIME).bitwiseAND(k(_TOP_BITS))
        out.append((lo * k(a) + hi * k(b) + k(c)) % PRIME + upper * k(1 << 31))
    return out


def hashes_sql(seed: str | int, n: int, *cols: str) -> list[str]:
    h = h60_sql(seed, *cols)
    lo, hi = f"({h} & {_LOW})", f"({h} >> 30)"
    return [
        f"(({lo} * {a} + {hi} * {b} + {c}) % {PRIME} + ((({lo} * {d} + {hi} * {e} + {f}) % {PRIME}) & {_TOP_BITS}) * {1 << 31})" for a, b, c, d, e, f in _sixes(seed, n)
    ]


def hashes_local(seed: str | int, n: int, *values) -> list[int]:
    h = h60_local(seed, *values)
    lo, hi = h & _LOW, h >> 30
    return [(lo * a + hi * b + c) % PRIME + ((((lo * d + hi * e + f) % PRIME) & _TOP_BITS) << 31) for a, b, c, d, e, f in _sixes(seed, n)]


def hashes_of(seed: str | int, n: int):
    """A function from an array of base hashes to a matrix (values, n) of the same hashes."""
    a, b, c, d, e, f = np.array(_sixes(seed, n), dtype=np.int64).T

    def run(h: np.ndarray) -> np.ndarray:
        lo, hi = (h & _LOW)[:, None], (h >> 30)[:, None]
        return (lo * a + hi * b + c) % PRIME + ((((lo * d + hi * e + f) % PRIME) & _TOP_BITS) << 31)

    return run


def hash_halves_of(seed: str | int, n: int):
    """The same hashes in two parts: from an array of base hashes the upper 29 bits of all n, and from base hashes and the numbers of their functions the lower 31."""
    a, b, c, d, e, f = np.array(_sixes(seed, n), dtype=np.int64).T

    def upper(h: np.ndarray) -> np.ndarray:
        x = (h & _LOW)[:, None] * d
        x += (h >> 30)[:, None] * e
        x += f
        for _ in range(2):  # the remainder by a Mersenne prime, without a division
            high = x >> 31
            x &= PRIME
            x += high
        x -= PRIME * (x >= PRIME)
        x &= _TOP_BITS
        return x

    def lower(h: np.ndarray, i: np.ndarray) -> np.ndarray:
        return ((h & _LOW) * a[i] + (h >> 30) * b[i] + c[i]) % PRIME

    return upper, lower


def node_id(col: str | Column, family: str = "md5") -> Column:
    """An ordinal in [0, 2^60) for a node of any type: whole numbers of that range stand for themselves, all else is hashed."""
    text = _col(col).cast("string")
    number = text.try_cast("long")
    own = number.isNotNull() & (number >= 0) & (number < F.lit(1 << 60)) & (number.cast("string") == text)
    return F.when(own, number).when(text.isNotNull(), h60("node", text, family=family))


def node_id_sql(col: str) -> str:
    n = f"TRY_CAST({col}::VARCHAR AS BIGINT)"
    return f"CASE WHEN {n} >= 0 AND {n} < {1 << 60} AND {n}::VARCHAR = {col}::VARCHAR THEN {n} WHEN {col} IS NOT NULL THEN {h60_sql('node', f'{col}::VARCHAR')} END"


def rho(h: Column) -> Column:
    """Trailing zeros, at most TOP; 0 counts as having them all."""
    return F.least(F.bit_count(h.bitwiseAND(-h) - 1), F.lit(TOP))


def rho_sql(h: str) -> str:
    return f"least(bit_count((({h}) & -({h})) - 1)::BIGINT, {TOP})"


def bit_of(h: Column) -> Column:
    """The bitmap with only the hash's bit."""
    return F.call_function("shiftleft", F.lit(1).cast("long"), rho(h))


def bit_of_sql(h: str) -> str:
    return f"(1::BIGINT << {rho_sql(h)})"


def coefficients(seed: str | int, degree: int) -> list[int]:
    return [int(hashlib.md5(f"{seed}/{i}".encode()).hexdigest()[:15], 16) % (PRIME - 1) + 1 for i in range(degree + 1)]


def poly(x: str | Column, seed: str | int, degree: int = 1) -> Column:
    """A polynomial of the degree over the prime field: (degree + 1)-wise independent values in [0, PRIME)."""
    first, *rest = coefficients(seed, degree)
    base = _col(x) % PRIME
    out = F.lit(first).cast("long")
    for c in rest:
        out = (out * base + F.lit(c).cast("long")) % PRIME
    return out


def poly_sql(x: str, seed: str | int, degree: int = 1) -> str:
    first, *rest = coefficients(seed, degree)
    out = f"{first}::BIGINT"
    for c in rest:
        out = f"(({out}) * (({x})::BIGINT % {PRIME}) + {c}) % {PRIME}"
    return out


def poly_hash(x: str | Column, seed: str | int, buckets: int) -> Column:
    return poly(x, seed, 1) % buckets


def poly_hash_sql(x: str, seed: str | int, buckets: int) -> str:
    return f"({poly_sql(x, seed, 1)}) % {buckets}"


def poly_sign(x: str | Column, seed: str | int) -> Column:
    """Four-wise independent 0 or 1."""
    return poly(x, seed, 3) % 2


def poly_sign_sql(x: str, seed: str | int) -> str:
    return f"({poly_sql(x, seed, 3)}) % 2"
