"""Word tests: an automaton folded over an array of labels, inside generated code; and an Arrow form for many expressions."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from rxpath.plans.automaton import compile_dfa
from rxpath.plans.regex import parse_regex


def rx_match(labels: Column, regex: str) -> Column:
    """Whether the labels spell a word of the expression."""
    dfa = compile_dfa(parse_regex(regex))
    moves = F.create_map(*[F.lit(x) for a, label, b in dfa.moves for x in (f"{a}|{label}", b)]) if dfa.moves else F.lit(None).cast("map<string,int>")
    go = lambda at, x: F.coalesce(F.try_element_at(moves, F.concat_ws("|", at.cast("string"), x)), F.lit(-1))
    return F.aggregate(labels, F.lit(0), go).isin([int(x) for x in dfa.finals])


def is_simple(path: Column) -> Column:
    return F.size(F.array_distinct(path)) == F.size(path)


def match_rows(df: DataFrame, labels: str, regex: str, out: str = "matches") -> DataFrame:
    """The word test with a different expression on every row, by Arrow batches."""

    def run(batches):
        for batch in batches:
            words, texts = batch.column(labels).to_pylist(), batch.column(regex).to_pylist()
            found = [None if w is None or t is None else compile_dfa(parse_regex(t)).accepts(w) for w, t in zip(words, texts, strict=True)]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(found, pa.bool_())], names=[*batch.schema.names, out])

    return df.mapInArrow(run, df.select("*", F.lit(True).alias(out)).schema)


def must_pass(ways: Column) -> Column:
    """An aggregate over rows of vertex arrays: the vertices that all of them have. For groups of bounded size."""
    return F.aggregate(F.collect_list(ways), F.first(ways), lambda a, b: F.array_intersect(a, b))


def register(spark: SparkSession) -> None:
    """SQL functions rx_match(labels, regex) and, over arrays of edges, the table function rx_reach(edges, regex, source)."""
    _register_match(spark)

    @F.udtf(returnType="target long, hops int")
    class Reach:
        """Vertices that walks of the expression join the source to, over the edges (src, label, dst) of one array."""

        def eval(self, edges, regex: str, source: int):
            dfa = compile_dfa(parse_regex(regex))
            moves, adj = dfa.step(), {}
            for e in edges or ():
                adj.setdefault(e["src"], []).append((e["label"], e["dst"]))
            seen, level, hops, told = {(source, 0)}, [(source, 0)], 0, set()
            while level:
                for v, a in level:
                    if a in dfa.finals and v not in told:
                        told.add(v)
                        yield v, hops
                nxt = {(w, moves[a, x]) for v, a in level for x, w in adj.get(v, ()) if (a, x) in moves} - seen
                seen |= nxt
                level, hops = sorted(nxt), hops + 1

    spark.udtf.register("rx_reach", Reach)


def _register_match(spark: SparkSession) -> None:
    @F.udf("boolean", useArrow=True)
    def match(labels, regex):
        return None if labels is None or regex is None else compile_dfa(parse_regex(regex)).accepts(labels)

    spark.udf.register("rx_match", match)


def path_query(spark: SparkSession, kind: str, view: str, regex: str, source: int | None = None, target: int | None = None) -> DataFrame:
    """A query over a registered edge view (src, label, dst): kind reach, paths or pairs."""
    from rxpath.operators.engine import reach
    from rxpath.operators.pairs import pairs
    from rxpath.operators.paths import enumerate_paths
    from rxpath.sources.graph import EdgeGraph

    g = EdgeGraph(spark.table(view))
    if kind == "pairs":
        return pairs(g, regex)
    q = spark.createDataFrame([(0, regex, source, target)], "query_id long, regex string, source long, target long")
    return reach(q, g) if kind == "reach" else enumerate_paths(q, g)
