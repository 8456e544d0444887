"""Other ways to answer a path query: parse each document to a tree, or fold its tags inside the JVM."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .automaton import OTHER, START, Dfa
from .paths import Step, parse


def dom(docs: DataFrame, xpath: str) -> DataFrame:
    """(doc_id, matches): a tree of every document in memory, then the search."""
    return docs.select("doc_id", F.xpath_int("payload", F.lit(f"count({xpath})")).cast("long").alias("matches"))


def dom_values(docs: DataFrame, xpath: str) -> DataFrame:
    """(doc_id, value) of every text that an XPath selects in a tree of each document."""
    return docs.select("doc_id", F.explode(F.xpath("payload", F.lit(f"{xpath}/text()"))).alias("value"))


def elements(docs: DataFrame) -> DataFrame:
    """(doc_id, pos, stop, depth, tag, value) of every element: the index of documents by tag, from their token table.

    Depth is a running sum of start and end tags; an element stops at the next end tag of its depth.
    """
    each = docs.select("doc_id", F.posexplode(F.regexp_extract_all("payload", F.lit(r"<(/?[A-Za-z_][\w.:-]*)[^<>]*>[^<]*"), F.lit(0))).alias("pos", "token"))
    name = F.regexp_extract("token", r"^</?([A-Za-z_][\w.:-]*)", 1)
    in_order = Window.partitionBy("doc_id").orderBy("pos")
    opens = ~F.startswith("token", F.lit("</"))
    rows = each.select("doc_id", F.col("pos").cast("long").alias("pos"), name.alias("tag"), opens.alias("opens"), F.regexp_extract("token", r">([^<]*)$", 1).alias("value"))
    rows = rows.withColumn("level", F.sum(F.when(F.col("opens"), 1).otherwise(-1)).over(in_order)).withColumn("depth", F.col("level") + F.when(F.col("opens"), 0).otherwise(1))
    rows = rows.withColumn("stop", F.lead("pos").over(Window.partitionBy("doc_id", "depth").orderBy("pos")))
    return rows.where("opens").select("doc_id", "pos", "stop", "depth", "tag", "value")


def structural(docs: DataFrame, query: str) -> DataFrame:
    """(doc_id, pos, value) of a query by joins of the element table with itself: a join a step, a semi-join a test.

    An element lies in another when it starts between that one's start and stop; a child is one level deeper.
    """
    table = elements(docs)

    def step(at: DataFrame, s: Step) -> DataFrame:
        """at: (doc_id, pos, stop, depth, home); the elements reached, each with the homes that it was reached from."""
        here = table if s.name == "*" else table.where(F.col("tag") == s.name)
        here = here.select(F.col("doc_id").alias("d"), F.col("pos").alias("p"), F.col("stop").alias("e"), F.col("depth").alias("h"), F.col("value").alias("v"))
        inside = (F.col("d") == F.col("doc_id")) & (F.col("p") > F.col("pos")) & (F.col("p") < F.col("stop"))
        outside = (F.col("d") == F.col("doc_id")) & (F.col("p") < F.col("pos")) & (F.col("e") > F.col("pos"))
        if s.axis in ("parent", "ancestor"):
            on = outside & (F.col("h") == F.col("depth") - 1) if s.axis == "parent" else outside
        elif s.axis:
            raise ValueError(f"{s.axis} is not read here")
        else:
            on = inside if s.deep else inside & (F.col("h") == F.col("depth") + 1)
        out = at.select("doc_id", "pos", "stop", "depth", "home").join(here, on).select("doc_id", F.col("p").alias("pos"), F.col("e").alias("stop"), F.col("h").alias("depth"), "home", F.col("v").alias("value")).distinct()
        for t in s.tests:
            out = tested(out, t)
        return out

    def tested(at: DataFrame, test) -> DataFrame:
        if test[0] == "and":
            for t in test[1]:
                at = tested(at, t)
            return at
        if test[0] == "or":
            out = tested(at, test[1][0])
            for t in test[1][1:]:
                out = out.unionByName(tested(at, t))
            return out.distinct()
        if test[0] != "path":
            raise ValueError(f"{test[0]} is not read here")
        found = at.withColumn("home", F.col("pos"))
        for s in test[1]:
            found = step(found, s)
        return at.join(found.select("doc_id", F.col("home").alias("pos")), ["doc_id", "pos"], "left_semi").select(*at.columns)

    out = None
    for path in parse(query):
        top = docs.select("doc_id", F.lit(-1).cast("long").alias("pos"), F.lit(1 << 60).alias("stop"), F.lit(0).cast("long").alias("depth"), F.lit(-1).cast("long").alias("home"))
        for s in path:
            top = step(top, s)
        out = top if out is None else out.unionByName(top)
    return out.select("doc_id", "pos", "value").distinct()


def shredded(docs: DataFrame, schema: str, field: str) -> DataFrame:
    """(doc_id, matches): documents as typed rows by a schema, a nested array field counted."""
    return docs.select("doc_id", F.coalesce(F.size(F.from_xml("payload", F.lit(schema))[field]), F.lit(0)).cast("long").alias("matches"))


def jvm_fold(docs: DataFrame, dfa: Dfa) -> DataFrame:
    """(doc_id, matches): the sequential machine as one expression over the array of a document's tags."""
    table = F.create_map(*(F.lit(x) for s, t, n in dfa.table() for x in (f"{s} {t}", n)))
    accepting = F.array(*(F.lit(s) for s, a in enumerate(dfa.accept) if a)).cast("array<int>")
    tags = F.regexp_extract_all("payload", F.lit(r"<(/?[A-Za-z_][\w.:-]*)"), F.lit(1))
    named = F.array(*(F.lit(t) for t in sorted(dfa.sigma)))
    zero = F.struct(F.array(F.lit(START)).alias("stack"), F.lit(0).cast("long").alias("n"))

    def step(a: Column, tag: Column) -> Column:
        symbol = F.when(F.array_contains(named, tag), tag).otherwise(F.lit(OTHER))
        state = F.element_at(table, F.concat(F.element_at(a["stack"], -1).cast("string"), F.lit(" "), symbol))
        pop = F.struct(F.slice(a["stack"], 1, F.size(a["stack"]) - 1).alias("stack"), a["n"].alias("n"))
        push = F.struct(F.concat(a["stack"], F.array(state)).alias("stack"), (a["n"] + F.array_contains(accepting, state).cast("long")).alias("n"))
        return F.when(F.startswith(tag, F.lit("/")), pop).otherwise(push)

    return docs.select("doc_id", F.aggregate(tags, zero, step, lambda a: a["n"]).alias("matches"))
