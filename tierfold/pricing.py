"""Price books in whole units of a thirtieth of a femto-dollar, so that sums do not depend on their order.

bytes x days x (micro-dollars per GB and month) is a whole number of these units, with GB = 10^9 bytes and a month of 30
days. Prices of requests and bytes moved are whole numbers of units as well.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UNITS_PER_USD = 3 * 10**16


@dataclass(frozen=True)
class Price:
    """What one storage type costs, in units. byte_day is micro-dollars per GB and month."""

    provider: str
    storage_type: str
    byte_day: int
    put: int
    get: int
    retrieval: int
    egress: int
    min_days: int
    price_source: str


def usd(x: float) -> int:
    return round(x * UNITS_PER_USD)


# Monthly prices of a GB in micro-dollars by provider (hot, cold, coldest, block storage); the requests of
# provider A, and the ratios of cold to hot. Providers B and C take A's requests and ratios: an assumption.
MONTHLY = {"A": (21000, 4000, 990, 80000), "B": (16600, 10000, 990, 150000), "C": (20000, 4000, 1200, 40000)}
HOT_PUT, HOT_GET, EGRESS_GB = 5e-6, 4e-7, 0.05
COLD_PUT, COLD_GET, COLD_DAYS, RETRIEVAL_GETS = 4, 25, 90, 3000


def book(provider: str) -> dict[str, Price]:
    hot, cold, coldest, block = MONTHLY[provider]
    source = "published" if provider == "A" else "storage published, requests assumed"
    put, get, out = usd(HOT_PUT), usd(HOT_GET), usd(EGRESS_GB) // 10**9
    fetch = COLD_GET * get * RETRIEVAL_GETS // 10**9
    return {
        "hot": Price(provider, "hot", hot, put, get, 0, out, 0, source),
        "cold": Price(provider, "cold", cold, COLD_PUT * put, COLD_GET * get, fetch, out, COLD_DAYS, source),
        "coldest": Price(provider, "coldest", coldest, COLD_PUT * put, COLD_GET * get, fetch, out, 2 * COLD_DAYS, "storage published, the rest assumed"),
        "block": Price(provider, "block", block, 0, 0, 0, out, 0, source),
    }


BOOKS = {p: book(p) for p in MONTHLY}
FIELDS = ["byte_day", "put", "get", "retrieval", "egress", "min_days"]
SCHEMA = "provider string, storage_type string, byte_day bigint, put bigint, get bigint, retrieval bigint, egress bigint, min_days int, price_source string"


def price_book(spark: SparkSession, providers: list[str] | None = None, types: tuple[str, ...] = ("hot", "cold", "coldest", "block")) -> DataFrame:
    """The prices as rows: a dozen at most, so that joins with them may broadcast."""
    rows = [tuple(vars(BOOKS[p][t]).values()) for p in providers or BOOKS for t in types]
    return spark.createDataFrame(rows, SCHEMA)


def sql_values(providers: list[str] | None = None, types: tuple[str, ...] = ("hot", "cold", "coldest", "block")) -> str:
    """The same rows as a SQL relation, for oracles."""
    rows = ", ".join("(" + ", ".join(f"'{v}'" if isinstance(v, str) else str(v) for v in vars(BOOKS[p][t]).values()) + ")" for p in providers or BOOKS for t in types)
    return f"(VALUES {rows}) AS book(provider, storage_type, byte_day, put, get, retrieval, egress, min_days, price_source)"


def dollars(units: Column | str) -> Column:
    """Units as dollars, rounded to 6 digits."""
    c = F.col(units) if isinstance(units, str) else units
    return F.round(c.cast("double") / F.lit(float(UNITS_PER_USD)), 6)


def units_sum(col: Column | str) -> Column:
    """A sum of units that cannot overflow."""
    c = F.col(col) if isinstance(col, str) else col
    return F.sum(c.cast("decimal(38,0)"))
