"""Attribute values as codes, profiles as packed longs.

Code 0 is null; values have codes 1..d in the order of their text. A profile packs the codes of a side's attributes
into one long, so a descriptor is a profile cut down by a bit mask, whatever its attributes.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tierules.model import Network, TieRule, TieSpecError

INLINE_VALUES = 64


@dataclass(frozen=True)
class Fields:
    """Places of attributes inside a packed long."""

    attrs: tuple[str, ...]
    values: tuple[tuple[str, ...], ...]
    shifts: tuple[int, ...]
    widths: tuple[int, ...]

    @staticmethod
    def of(attrs, values) -> Fields:
        widths = tuple(max(1, len(v).bit_length()) for v in values)
        shifts = tuple(sum(widths[:i]) for i in range(len(widths)))
        if sum(widths) > 62:
            raise TieSpecError("the attributes of one side need more than 62 bits")
        return Fields(tuple(attrs), tuple(map(tuple, values)), shifts, widths)

    def field_bits(self, i: int) -> int:
        return ((1 << self.widths[i]) - 1) << self.shifts[i]

    def bits(self, mask: int) -> int:
        """The bits of all attributes in mask."""
        return sum(self.field_bits(i) for i in range(len(self.attrs)) if mask >> i & 1)

    def get(self, code: Column, i: int) -> Column:
        return F.shiftright(code, self.shifts[i]).bitwiseAND(F.lit((1 << self.widths[i]) - 1).cast("long"))

    def present(self, code: Column) -> Column:
        """Bit mask of the attributes that are not null in code."""
        out = F.lit(0)
        for i in range(len(self.attrs)):
            out = out + F.when(code.bitwiseAND(F.lit(self.field_bits(i)).cast("long")) != 0, 1 << i).otherwise(0)
        return out.cast("int")

    def masks(self) -> range:
        return range(1 << len(self.attrs))

    def key(self, descriptor: dict[str, str]) -> tuple[int, int | None]:
        """(mask, packed key) of a descriptor; None as key if a value is known to no row."""
        mask = key = 0
        unseen = False
        for a, v in descriptor.items():
            if a not in self.attrs:
                raise TieSpecError(f"unknown attribute: {a}")
            i = self.attrs.index(a)
            mask |= 1 << i
            if v in self.values[i]:
                key |= (self.values[i].index(v) + 1) << self.shifts[i]
            else:
                unseen = True
        return mask, None if unseen else key

    def word(self, i: int, key: Column) -> Column:
        """attribute:value of key's field i, with the values inlined."""
        words = F.array(*[F.lit(f"{self.attrs[i]}:{v}") for v in self.values[i]]) if self.values[i] else F.array(F.lit(""))
        return F.get(words, (self.get(key, i) - 1).cast("int"))

    def text(self, mask: Column, key: Column, words: dict[int, Column] | None = None) -> Column:
        """Canonical text of a descriptor: attributes by name, comma-joined; words replaces inlined values."""
        parts = []
        for i in sorted(range(len(self.attrs)), key=lambda i: self.attrs[i]):
            word = words[i] if words and i in words else self.word(i, key)
            parts.append(F.when(mask.bitwiseAND(F.lit(1 << i)) != 0, word))
        return F.concat_ws(", ", *parts) if parts else F.lit("")

    def with_text(self, df: DataFrame, mask: str, key: str, out: str) -> DataFrame:
        """df with the text of a descriptor; values of wide domains come from a join with their table."""
        words, gone = {}, []
        for i, values in enumerate(self.values):
            if len(values) > INLINE_VALUES:
                code, word = f"_c_{out}_{i}", f"_w_{out}_{i}"
                known = df.sparkSession.createDataFrame([(k + 1, f"{self.attrs[i]}:{v}") for k, v in enumerate(values)], f"`{code}` long, `{word}` string")
                df = df.join(known, self.get(F.col(key), i) == F.col(code), "left")
                words[i] = F.col(word)
                gone += [code, word]
        return df.withColumn(out, self.text(F.col(mask), F.col(key), words)).drop(*gone)


@dataclass(frozen=True)
class Encoding:
    node: Fields
    edge: Fields

    def with_rule(self, df: DataFrame) -> DataFrame:
        """df(lmask, lkey, wmask, wkey, rmask, rkey) with the canonical text of the rule."""
        for fields, side in ((self.node, "l"), (self.edge, "w"), (self.node, "r")):
            df = fields.with_text(df, f"{side}mask", f"{side}key", f"_{side}_text")
        arrow = F.when(F.col("wmask") == 0, F.lit(") -> (")).otherwise(F.concat(F.lit(") -["), F.col("_w_text"), F.lit("]-> (")))
        return df.withColumn("rule", F.concat(F.lit("("), F.col("_l_text"), arrow, F.col("_r_text"), F.lit(")"))).drop("_l_text", "_w_text", "_r_text")

    def rule_key(self, rule: TieRule):
        """((lmask, lkey), (wmask, wkey), (rmask, rkey))"""
        return self.node.key(rule.lhs), self.edge.key(rule.edge), self.node.key(rule.rhs)


def dictionary(net: Network) -> DataFrame:
    """(side, attr, code, value, n): every value of every attribute with its code and number of rows."""
    from pyspark.sql import Window

    parts = None
    for side, df, attrs in (("node", net.nodes, net.spec.node_attrs), ("edge", net.edges, net.spec.edge_attrs)):
        for a in attrs:
            part = df.groupBy(F.col(a).cast("string").alias("value")).agg(F.count("*").alias("n")).select(F.lit(side).alias("side"), F.lit(a).alias("attr"), "value", "n")
            parts = part if parts is None else parts.unionByName(part)
    valued = parts.where(F.col("value").isNotNull()).withColumn("code", F.row_number().over(Window.partitionBy("side", "attr").orderBy("value")))
    nulls = parts.where(F.col("value").isNull()).withColumn("code", F.lit(0))
    return valued.unionByName(nulls).select("side", "attr", "code", "value", "n")


def domains(df: DataFrame, attrs) -> list[list[str]]:
    """Sorted values of each attribute; their number is what the driver sees, not the rows."""
    if not attrs:
        return []
    row = df.agg(*[F.sort_array(F.collect_set(F.col(a).cast("string"))).alias(a) for a in attrs]).first()
    return [list(row[a]) for a in attrs]


def pack(df: DataFrame, fields: Fields, out: str) -> DataFrame:
    """df with the packed profile of its attributes in column `out`."""
    code = F.lit(0).cast("long")
    for i, a in enumerate(fields.attrs):
        value = F.col(a).cast("string")
        if len(fields.values[i]) <= INLINE_VALUES:
            at = F.coalesce(F.array_position(F.array(*[F.lit(v) for v in fields.values[i]]), value), F.lit(0)) if fields.values[i] else F.lit(0)
        else:
            known = df.sparkSession.createDataFrame([(v, k + 1) for k, v in enumerate(fields.values[i])], f"`_v{i}` string, `_c{i}` long")
            df = df.join(known, value == F.col(f"_v{i}"), "left")
            at = F.coalesce(F.col(f"_c{i}"), F.lit(0))
        code = code + F.shiftleft(at.cast("long"), fields.shifts[i])
    return df.withColumn(out, code)
