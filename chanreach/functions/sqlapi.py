"""SQL names for the methods (U1-U5): expressions, aggregates and table functions, registered on a session."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import AnalyzeArgument, AnalyzeResult, pandas_udf, udtf
from pyspark.sql.types import LongType, StructField, StructType

from chanreach.functions import hll
from chanreach.operators.exact import BackwardScan
from chanreach.session import ship

_CELL_RANK = """create or replace temporary function {name}(x bigint, k int) returns int return {body}"""


def estimate_packed(regs: pd.Series) -> pd.Series:
    return pd.Series([float(hll.estimate_array(np.frombuffer(r, np.int8)[None, :])[0]) if r is not None else None for r in regs])


def registers_of(cell: pd.Series, rank: pd.Series, cells: pd.Series) -> bytes:
    out = np.zeros(int(cells.iloc[0]) if len(cells) else 0, np.int8)
    np.maximum.at(out, cell.to_numpy(), rank.to_numpy().astype(np.int8))
    return out.tobytes()


@udtf(returnType="src: bigint, hop: int, node: bigint, at_t: bigint")
class ChannelsOf:
    """channels_of(contacts, node, omega): all nodes that contacts given as an array of structs lead to, hop by hop. Contacts of
    equal time chain in the order of their iid if a fourth argument says 'rank'."""

    def eval(self, contacts: list, node: int, omega: int, tie: str = "strict") -> Iterator[tuple]:
        rank = tie == "rank"
        rows = sorted((c["t"], c["iid"] if rank else 0, c["src"], c["dst"]) for c in contacts or [])
        level = {(node, None, None)}
        hop = 0
        while level:
            hop += 1
            nxt = set()
            for at, start, end in level:
                for t, i, u, v in rows:
                    if u == at and (end is None or (t, i) > end and (rank or t > end[0])) and (start is None or t - start < omega):
                        nxt.add((v, t if start is None else start, (t, i)))
            for v, t in sorted({(v, e[0]) for v, _, e in nxt}):
                yield node, hop, v, t
            level = nxt


class ReachScan:
    """reach_scan(table(contacts) partition by part order by t desc, omega): the backward scan of each part. Parts must hold
    whole slabs with their halo, as the time grid makes them; with one part, the whole log. With 'rank' as a further argument
    and an order by t desc, iid desc, contacts of equal time chain in the order of their iid."""

    @staticmethod
    def analyze(contacts: AnalyzeArgument, omega: AnalyzeArgument, tie: AnalyzeArgument | None = None) -> AnalyzeResult:
        schema = StructType([StructField(c, LongType()) for c in ("src", "dst", "end_t")])
        return AnalyzeResult(schema=schema)

    def __init__(self) -> None:
        self.scan: BackwardScan | None = None
        self.best: dict[tuple[int, int], int] = {}
        self.now, self.pending = None, []

    def eval(self, row, omega: int, tie: str = "strict") -> None:
        if self.scan is None:
            self.scan = BackwardScan(omega, tie == "strict")
        if row["t"] != self.now or tie == "rank":
            self._flush()
            self.now = row["t"]
        self.pending.append((row["src"], row["dst"], True))

    def _flush(self) -> None:
        if self.pending:
            for u, z, end in self.scan.step(self.now, self.pending):
                self.best[u, z] = end
            self.pending = []

    def terminate(self) -> Iterator[tuple]:
        if self.scan is not None:
            self._flush()
        for (u, z), end in self.best.items():
            yield u, z, end


def register(spark: SparkSession, contacts: DataFrame | None = None) -> None:
    """cell_of(x, k), rank_of(x, k), hll_registers(cell, rank, cells), hll_estimate(binary), channels_of, reach_scan; and the
    view ``interaction`` over ``contacts``."""
    ship(spark)
    h = "(xxhash64(x) & 1152921504606846975)"
    rest = f"({h} & (shiftleft(1L, 60 - k) - 1))"
    spark.sql(_CELL_RANK.format(name="cell_of", body=f"cast(shiftright({h}, 60 - k) as int)"))
    spark.sql(_CELL_RANK.format(name="rank_of", body=f"case when {rest} = 0 then 61 - k else bit_count(({rest} & -{rest}) - 1) + 1 end"))
    spark.udf.register("hll_estimate", pandas_udf(estimate_packed, "double"))
    spark.udf.register("hll_registers", pandas_udf(registers_of, "binary"))
    spark.udtf.register("channels_of", ChannelsOf)
    spark.udtf.register("reach_scan", udtf(ReachScan))
    if contacts is not None:
        contacts.createOrReplaceTempView("interaction")
