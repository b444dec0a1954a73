"""The columns of doubles that the experiments run on, with the order that makes each a sequence."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Column:
    name: str
    table: str
    expr: str
    order: tuple[str, ...]
    series: bool = False
    ties: tuple[str, ...] = ()

    @property
    def keys(self) -> tuple[str, ...]:
        """The order and, where it leaves ties, the order that their table has them in, so that every run has the same sequence."""
        return (*self.order, *self.ties)

    @property
    def duck(self) -> str:
        """The table as DuckDB SQL: the elements of an array are rows."""
        return f"(SELECT vec_id, generate_subscripts(embedding, 1) - 1 AS pos, unnest(embedding) AS x FROM {self.table})" if self.table == "embeddings" else self.table


# lineitem has no unique key: ties in all of this are equal in every column compared
_LINE = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_quantity", "l_discount", "l_tax")
_PRICE = "l_extendedprice"

COLUMNS = {
    c.name: c
    for c in (
        Column("price", "lineitem", _PRICE, _LINE),
        Column("quantity", "lineitem", "l_quantity", _LINE),
        Column("discount", "lineitem", "l_discount", _LINE),
        Column("tax", "lineitem", "l_tax", _LINE),
        Column("totalprice", "orders", "o_totalprice", ("o_orderdate", "o_orderkey"), True),
        Column("c_acctbal", "customer", "c_acctbal", ("c_custkey",)),
        Column("s_acctbal", "supplier", "s_acctbal", ("s_suppkey",)),
        Column("retailprice", "part", "p_retailprice", ("p_partkey",)),
        Column("value", "events", "value", ("ts",), True, ("event_id",)),
        Column("revenue", "lineitem", f"{_PRICE} * (1 - l_discount)", _LINE),
        Column("charge", "lineitem", f"{_PRICE} * (1 - l_discount) * (1 + l_tax)", _LINE),
        Column("angle", "events", "radians(value)", ("ts",), True, ("event_id",)),
        Column("zero_heavy", "lineitem", "case when l_returnflag = 'R' then l_tax else cast(0 as double) end", ("l_returnflag", *_LINE)),
        Column("n_chars", "documents", "cast(n_chars as double)", ("doc_id",)),
        Column("widened", "embeddings", "cast(x as double)", ("vec_id", "pos")),
    )
}

#: The nine columns of the tables as they are.
PLAIN = ["price", "quantity", "discount", "tax", "totalprice", "c_acctbal", "s_acctbal", "retailprice", "value"]
DERIVED = ["revenue", "charge", "angle", "zero_heavy", "n_chars"]
#: All columns of the size comparison: these and the 32-bit weights widened, whose rows are the elements of an array.
ALL = [*PLAIN, *DERIVED, "widened"]
