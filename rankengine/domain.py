"""Order-preserving integer codes for the fixed-universe methods, and grids of quantile fractions."""

from __future__ import annotations

from dataclasses import dataclass, replace
from decimal import Decimal

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Domain:
    """A universe [0, 2^log_u) and the code of a column in it.

    kinds: `integer` (value + offset), `cents` (rounded hundredths + offset), `date` (days since
    the epoch), `seconds` (since `origin`), `float` (32 order-preserving bits).
    """

    kind: str
    log_u: int
    offset: int = 0
    origin: str = "1970-01-01 00:00:00"

    def encode(self, column: str | Column) -> Column:
        c = F.col(column) if isinstance(column, str) else column
        if self.kind == "integer":
            code = c.cast("long")
        elif self.kind == "cents":
            code = F.round(c.cast("double") * 100).cast("long")
        elif self.kind == "date":
            code = F.unix_date(c.cast("date")).cast("long")
        elif self.kind == "seconds":
            code = F.timestamp_diff("SECOND", F.lit(self.origin).cast("timestamp_ntz"), c.cast("timestamp_ntz"))
        elif self.kind == "float":
            return float_code(c)
        else:
            raise ValueError(f"no such kind of domain: {self.kind}")
        return code + F.lit(self.offset)

    def decode(self, code: str | Column) -> Column:
        c = (F.col(code) if isinstance(code, str) else code) - F.lit(self.offset)
        if self.kind == "cents":
            return c / F.lit(100.0)
        if self.kind == "date":
            return F.date_from_unix_date(c.cast("int"))
        if self.kind == "seconds":
            return F.lit(self.origin).cast("timestamp_ntz") + F.make_dt_interval(secs=c)
        if self.kind == "float":
            raise ValueError("float codes are decoded by float_value in numpy")
        return c

    def fitting(self, df: DataFrame, column: str, limit: int = 32) -> "Domain":
        """This domain, or the smallest wider one that holds all codes of `df`; hashes take up to `limit` bits."""
        most = df.agg(F.max(self.encode(column))).first()[0]
        return replace(self, log_u=max(self.log_u, min(limit, int(most or 0).bit_length())))

    def checked(self, df: DataFrame, column: str, item: str = "item") -> DataFrame:
        """`df` with the code as `item`; a value outside the universe fails when it is read."""
        code = self.encode(column)
        ok = (code >= 0) & (code < (1 << self.log_u))
        return df.where(F.col(column).isNotNull()).withColumn(item, F.when(ok, code).otherwise(F.raise_error(F.concat(F.lit("outside the universe: "), F.col(column).cast("string"))).cast("long")))


def float_code(column: Column) -> Column:
    """IEEE-754 single bits in an order-preserving unsigned code; -0.0 counts as 0.0, NaN comes last."""
    value = F.when(column == 0, F.lit(0.0)).otherwise(column).cast("float")
    # Exponent and fraction from arithmetic: sign * 2^e * (1 + f / 2^23).
    size = F.abs(value.cast("double"))
    exponent = F.greatest(F.floor(F.log2(size)), F.lit(-126))
    # log2 of a double may round up to the next power just below it, or down just above.
    exponent = F.when(F.pow(F.lit(2.0), exponent) > size, exponent - 1).when(F.pow(F.lit(2.0), exponent + 1) <= size, exponent + 1).otherwise(exponent)
    exponent = F.greatest(exponent, F.lit(-126))
    scaled = (size / F.pow(F.lit(2.0), exponent) * F.lit(float(1 << 23))).cast("long")
    magnitude = F.when(size == 0, F.lit(0)).when(size == float("inf"), F.lit(255 << 23)).otherwise((exponent.cast("long") + 126) * F.lit(1 << 23) + scaled)
    code = F.when(value < 0, F.lit((1 << 31) - 1) - magnitude).otherwise(F.lit(1 << 31) + magnitude)
    return F.when(F.isnan(column), F.lit((1 << 32) - 1)).otherwise(code)


#: Coded columns of the given tables: name -> (table, column, domain).
STREAMS = {
    "price": ("lineitem", "l_extendedprice", Domain("cents", 24)),
    "total": ("orders", "o_totalprice", Domain("cents", 26)),
    "value": ("events", "value", Domain("cents", 16)),
    "chars": ("documents", "n_chars", Domain("integer", 17)),
    "quantity": ("lineitem", "l_quantity", Domain("integer", 6)),
    "ts": ("events", "ts", Domain("seconds", 22, origin="2024-01-01 00:00:00")),
    "balance": ("customer", "c_acctbal", Domain("cents", 21, offset=100_000)),
    "date": ("orders", "o_orderdate", Domain("date", 15)),
}


def grid(eps: float | str) -> list[Decimal]:
    """eps, 2 eps, ... up to 1 - eps, as exact decimals."""
    e = Decimal(str(eps))
    if not 0 < e < 1:
        raise ValueError("eps must lie between 0 and 1")
    out, k = [], 1
    while k * e <= 1 - e:
        out.append((k * e).quantize(Decimal("0.000000001")))
        k += 1
    return out or [Decimal("0.500000000")]


def fractions(phis) -> list[Decimal]:
    out = [Decimal(str(p)).quantize(Decimal("0.000000001")) for p in phis]
    if any(not 0 < p < 1 for p in out):
        raise ValueError("a quantile fraction must lie strictly between 0 and 1")
    return sorted(set(out))


def phi_frame(spark: SparkSession, phis) -> DataFrame:
    rows = ", ".join(f"(cast({p} as decimal(18,9)))" for p in fractions(phis))
    return spark.sql(f"select * from values {rows} as t(phi)")
