"""Node ids: the kind's code in the upper 6 bits; below, the key itself or 58 bits of the hash of a text key.

Two of 28 million text keys share 58 bits with a chance of about one in a thousand; `audited` in the graph module looks
for that when a graph is stored, so that two entities never become one silently."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Kinds in order of their codes; text kinds have names that ids don't hold.
NUMERIC = ("region", "nation", "customer", "supplier", "part", "size", "order", "year", "key", "doc", "quality", "toxic", "page", "conv", "vec", "label", "item")
TEXT = ("segment", "brand", "type", "pname", "priority", "status", "lang", "source", "host", "role", "node")
CODES = {k: i + 1 for i, k in enumerate(NUMERIC + TEXT)}
SHIFT = 58  # codes are below 32, so ids are positive
LOW = (1 << SHIFT) - 1


def packed(kind: str, key: Column) -> Column:
    """The id of a node; null for a null key. Numeric keys must be from 0 up to 58 bits, or the query fails."""
    if kind in NUMERIC:
        low = key.cast("long")
        low = F.when((low < 0) | (low > LOW), F.raise_error(F.concat(F.lit(f"{kind} keys must be from 0 to {LOW}: "), low.cast("string"))).cast("long")).otherwise(low)
    else:
        low = F.when(key.isNotNull(), F.xxhash64(key.cast("string")).bitwiseAND(F.lit(LOW)))
    return low + F.lit(CODES[kind] << SHIFT)


def code_of(node: Column) -> Column:
    return F.shiftright(node, SHIFT)


def name_of(node: Column, text: Column) -> Column:
    """kind:key; `text` is the name from the dictionary for ids of text kinds."""
    kinds = F.array(*[F.lit(k) for k in NUMERIC])
    key = node.bitwiseAND(F.lit(LOW)).cast("string")
    return F.when(code_of(node) <= len(NUMERIC), F.concat(F.get(kinds, (code_of(node) - 1).cast("int")), F.lit(":"), key)).otherwise(text)
