"""Set signatures: one bit (or k bits) an element in ``b`` bits, kept as a struct of 64-bit words w0, w1, ...

If s is a subset of t, every bit of s's signature is set in t's; the converse may fail (a false drop).
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import encode

#: Largest address length: 2^30 addresses.
MAX_PART_BITS = 30


def n_words(b: int) -> int:
    return (b + 63) // 64


def bit_mod(code: Column, b: int, seed: int = 0) -> Column:
    """Bit by remainder; further bits of an element step on by double hashing."""
    if not seed or b < 3:
        return F.pmod(code, F.lit(b).cast("bigint"))
    step = F.lit(1) + F.pmod(F.call_function("div", code, F.lit(b).cast("bigint")), F.lit(b - 1).cast("bigint"))
    return F.pmod(F.pmod(code, F.lit(b).cast("bigint")) + F.lit(seed) * step, F.lit(b).cast("bigint"))


def bit_lcg(code: Column, b: int, seed: int = 0) -> Column:
    """Bit by one linear-congruential step seeded with the element; stays below 2^62, so nothing overflows."""
    x = code.bitwiseAND(F.lit(0x7FFFFFFF).cast("bigint"))
    for _ in range(seed + 1):
        x = (x * F.lit(1103515245).cast("bigint") + F.lit(12345)).bitwiseAND(F.lit(0x7FFFFFFF).cast("bigint"))
    return F.pmod(F.shiftright(x, 8), F.lit(b).cast("bigint"))


def bit_mix(code: Column, b: int, seed: int = 0) -> Column:
    """Bit by a mixing hash."""
    return F.pmod(F.xxhash64(code, F.lit(seed)) if seed else F.xxhash64(code), F.lit(b).cast("bigint"))


def bit_md5(code: Column, b: int, seed: int = 0) -> Column:
    """As :func:`bit_mix`, by a hash that other engines have too."""
    text = code.cast("string") if not seed else F.concat(F.lit(f"{seed}:"), code.cast("string"))
    return F.pmod(encode.fold(text, "md5"), F.lit(b).cast("bigint"))


GENERATORS: dict[str, Callable[..., Column]] = {"mod": bit_mod, "lcg": bit_lcg, "mix": bit_mix, "md5": bit_md5}


def bits_k(code: Column, b: int, k: int = 1, msig: str = "mod") -> list[Column]:
    """The k bits of an element."""
    return [GENERATORS[msig](code, b, seed) for seed in range(k)]


def _word(bits: list[Column], word: int, of: int) -> Column:
    """The bits that fall into one of ``of`` words, as a long."""
    parts = [_shift(bit) if of == 1 else F.when(F.shiftright(bit, 6) == word, _shift(bit)).otherwise(F.lit(0).cast("bigint")) for bit in bits]
    out = parts[0]
    for p in parts[1:]:
        out = out.bitwiseOR(p)
    return out


def _shift(bit: Column) -> Column:
    return F.call_function("shiftleft", F.lit(1).cast("bigint"), bit.bitwiseAND(F.lit(63).cast("bigint")).cast("int"))


def _gather(word: int, of: int) -> Callable[[Column, Column], Column]:
    return lambda acc, bit: acc.bitwiseOR(_word([bit], word, of))


def of_array(elems: Column, b: int, msig: str = "mod", k: int = 1, code: Callable[[Column], Column] = encode.identity) -> Column:
    """Signature of an array column; zero for an empty set.  Bits are computed once and then gathered word by word."""
    zero = F.lit(0).cast("bigint")

    def words(bits: Column) -> Column:
        return F.struct(*(F.aggregate(bits, zero, _gather(w, n_words(b))).alias(f"w{w}") for w in range(n_words(b))))

    if n_words(b) == 1:
        return F.struct(F.aggregate(elems, zero, lambda acc, x: acc.bitwiseOR(_word(bits_k(code(x), b, k, msig), 0, 1))).alias("w0"))
    bits = F.transform(elems, lambda x: bits_k(code(x), b, 1, msig)[0]) if k == 1 else F.flatten(F.transform(elems, lambda x: F.array(*bits_k(code(x), b, k, msig))))
    # A one-element array binds the bits to a name for all words.
    return F.get(F.transform(F.array(bits), words), F.lit(0))


def of_rows(df: DataFrame, id_: str, elem: str, b: int, msig: str = "mod", k: int = 1, code: Callable[[Column], Column] = encode.identity, arrays: bool = True) -> DataFrame:
    """id, elems, card, sig from (id, element) rows in a single aggregation; rows with a null element make an empty set."""
    bits = bits_k(code(F.col(elem)), b, k, msig)
    words = [F.coalesce(F.bit_or(F.when(F.col(elem).isNotNull(), _word(bits, w, n_words(b)))), F.lit(0).cast("bigint")).alias(f"w{w}") for w in range(n_words(b))]
    got = df.groupBy(F.col(id_).alias("id")).agg(F.collect_set(elem).alias("elems"), *words)
    out = got.select("id", "elems", F.size("elems").alias("card"), F.struct(*(F.col(f"w{w}") for w in range(n_words(b)))).alias("sig"))
    return out if arrays else out.drop("elems")


def contained(sub: Column, sup: Column, b: int) -> Column:
    """Whether every bit of ``sub`` is set in ``sup``."""
    tests = [sub[f"w{w}"].bitwiseAND(F.bitwise_not(sup[f"w{w}"])) == 0 for w in range(n_words(b))]
    out = tests[0]
    for t in tests[1:]:
        out = out & t
    return out


def meets(left: Column, right: Column, b: int) -> Column:
    """Whether two signatures share a bit: necessary for sets that overlap."""
    tests = [left[f"w{w}"].bitwiseAND(right[f"w{w}"]) != 0 for w in range(n_words(b))]
    out = tests[0]
    for t in tests[1:]:
        out = out | t
    return out


def partial(sig: Column, d: int) -> Column:
    """The low d bits."""
    if not 0 <= d <= MAX_PART_BITS:
        raise ValueError(f"d must lie in 0..{MAX_PART_BITS}")
    return sig["w0"].bitwiseAND(F.lit((1 << d) - 1).cast("bigint"))


def address(part: Column, slots: int | None = None) -> Column:
    """Direct address, or one of ``slots`` by remainder."""
    return part if slots is None else F.pmod(part, F.lit(slots).cast("bigint"))


def is_subset_capable(hash_: Callable[[frozenset], int], sets: list[frozenset], masks: list[int]) -> bool:
    """Test helper: under every mask the hash of a subset is contained in the hash of the set."""
    return all(hash_(s) & m & ~(hash_(t) & m) == 0 for s in sets for t in sets if s <= t for m in masks)
