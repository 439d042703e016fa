"""Small subgraphs for other tools: DOT, GraphML and JSON lines, each written by Spark as one text file."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Edges of a subgraph that one file may hold.
MOST_EDGES = 500_000


def _quoted(c: Column) -> Column:
    return F.concat(F.lit('"'), F.replace(F.replace(c, F.lit("\\"), F.lit("\\\\")), F.lit('"'), F.lit('\\"')), F.lit('"'))


def _escaped(c: Column) -> Column:
    for mark, name in (("&", "&amp;"), ("<", "&lt;"), (">", "&gt;"), ('"', "&quot;")):
        c = F.replace(c, F.lit(mark), F.lit(name))
    return c


def _write(parts: list[DataFrame], path: str) -> None:
    """Parts of the file in their order, the lines of each sorted."""
    out = None
    for k, part in enumerate(parts):
        lines = part.select(F.lit(k).alias("part"), F.col("line"))
        out = lines if out is None else out.unionByName(lines)
    out.repartition(1).sortWithinPartitions("part", "line").select("line").write.mode("overwrite").text(path)


def export(edges: DataFrame, path: str, form: str = "dot", most: int = MOST_EDGES) -> None:
    """Write ``edges`` (src, dst, any other columns) as 'dot', 'graphml' or 'json' into the folder ``path``."""
    if edges.limit(most + 1).count() > most:
        raise ValueError(f"more than {most} edges are no small subgraph")
    spark = edges.sparkSession
    rest = [c for c in edges.columns if c not in ("src", "dst")]
    line = lambda *texts: spark.createDataFrame([(t,) for t in texts], "line string")
    src, dst = F.col("src").cast("string"), F.col("dst").cast("string")
    if form == "json":
        _write([edges.select(F.to_json(F.struct(*edges.columns)).alias("line"))], path)
    elif form == "dot":
        label = F.concat_ws(" ", *[F.col(c).cast("string") for c in rest])
        body = F.concat(F.lit("  "), _quoted(src), F.lit(" -> "), _quoted(dst), F.lit(" [label="), _quoted(label), F.lit("];"))
        _write([line("digraph lineage {"), edges.select(body.alias("line")), line("}")], path)
    elif form == "graphml":
        nodes = edges.select(F.explode(F.array(src, dst)).alias("node")).where("node is not null").distinct()
        data = [F.concat(F.lit(f'<data key="{c}">'), _escaped(F.coalesce(F.col(c).cast("string"), F.lit(""))), F.lit("</data>")) for c in rest]
        body = F.concat(F.lit('<edge source="'), _escaped(src), F.lit('" target="'), _escaped(dst), F.lit('">'), *data, F.lit("</edge>"))
        head = line('<?xml version="1.0" encoding="UTF-8"?><graphml xmlns="http://graphml.graphdrawing.org/xmlns">' + "".join(f'<key id="{c}" for="edge" attr.name="{c}" attr.type="string"/>' for c in rest) + '<graph edgedefault="directed">')
        _write([head, nodes.select(F.concat(F.lit('<node id="'), _escaped(F.col("node")), F.lit('"/>')).alias("line")), edges.where("src is not null and dst is not null").select(body.alias("line")), line("</graph></graphml>")], path)
    else:
        raise ValueError(f"unknown form {form}")
