"""SQL access to a store: views of its parts and blocks, and a table function that prunes parts."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.store import Store


def register(spark: SparkSession, store: Store, name: str) -> None:
    """Temporary views <name>_parts and <name>_blocks, and the function <name>_scan(q_lo, q_hi).

    The function joins parts to the blocks that meet the range, so parts are pruned at run time from the blocks' side,
    and the range filters reach the files. Bounds are timestamps or numbers, as the store's.
    """
    v = store.current()
    rows = store.scan_all()
    rows.createOrReplaceTempView(f"{name}_parts")
    d = store.descriptor_frame().selectExpr("explode(sequence(part_first, part_first + sub_count - 1)) AS part_id", "lo_from", "hi_to")
    d.createOrReplaceTempView(f"{name}_blocks")
    kind = rows.schema[v.spec.lo].dataType.simpleString()
    number = {"timestamp_ntz": "unix_micros(CAST({} AS TIMESTAMP))", "timestamp": "unix_micros({})", "date": "unix_date({})"}.get(kind, "CAST({} AS DOUBLE)")
    columns = ", ".join(f"p.`{c}`" for c in rows.columns if c != "part_id")
    returns = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields if f.name != "part_id")
    spark.sql(
        f"""CREATE OR REPLACE TEMPORARY FUNCTION {name}_scan(q_lo {kind}, q_hi {kind}) RETURNS TABLE ({returns})
        RETURN SELECT {columns} FROM {name}_parts p JOIN {name}_blocks b ON p.part_id = b.part_id
        WHERE b.lo_from <= {number.format('q_hi')} AND b.hi_to >= {number.format('q_lo')} AND p.`{v.spec.lo}` <= q_hi AND p.`{v.spec.hi}` >= q_lo"""
    )


def blocks_for(spark: SparkSession, store: Store, q_lo: float, q_hi: float) -> DataFrame:
    """(part_id) of the parts that a numeric range meets, by a Python table function: SELECT * FROM spanplan_blocks(lo, hi)."""
    rows = [(d[1], d[2], d[7], d[10]) for d in store.current().descriptors]

    class Blocks:
        def eval(self, q_lo: float, q_hi: float):
            for first, count, lo_from, hi_to in rows:
                if lo_from <= q_hi and hi_to >= q_lo:
                    for k in range(count):
                        yield (first + k,)

    made = F.udtf(Blocks, returnType="part_id int")
    spark.udtf.register("spanplan_blocks", made)
    return made(F.lit(q_lo), F.lit(q_hi))
