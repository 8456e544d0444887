"""Document families built from the given tables: grammars, whole documents, and ordered fragments of huge ones."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from nestpath.operators import lex
from nestpath.operators.grammar import Grammar, from_text
from nestpath.plans.scratch import materialize, release, ship_package

GRAMMARS = {
    "flatrows": "table: row*; row: key part supp line qty price discount tax flag status ship returned? bulk?",
    "catalog": "catalog: customer* supplier* part* nation* region* order* item*; customer: key name balance segment nationkey debt?; supplier: key name balance nationkey debt?; "
    "part: key name brand type size price; nation: key name regionkey; region: key name; order: key cust status total date priority urgent? premium?; "
    "item: key part supp line qty price discount tax flag status ship returned? bulk?",
    "trade": "world: region*; region: name nation*; nation: name customer*; customer: key name segment debt? order*; "
    "order: key status date total priority urgent? premium? open? item*; item: line qty price returned? bulk? part; part: key name brand type",
    "pages": "html: head body; head: meta title style script; body: nav div article footer; nav: ul; ul: li*; li: a; article: h1 p* b* br*",
    "pages_recursive": "html: head body; head: meta title style script; body: nav div article footer; nav: ul; ul: li*; li: a; article: h1 p; p: b?; b: br p*",
    "library": "doc: id lang source body label?; label: quality toxic; body: line*",
    "feed": "feed: id entry*; entry: id type value props; props: k",
    "dialogue": "dialogue: conv turns*; turns: turn role text",
    "vectors": "vec: id label dim*",
}
END = 2**31 - 1


def grammar(family: str) -> Grammar:
    return from_text(GRAMMARS[family])


def text(value: Column) -> Column:
    """A value as escaped text."""
    out = value.cast("string")
    for plain, coded in (("&", "&amp;"), ("<", "&lt;"), (">", "&gt;")):
        out = F.replace(out, F.lit(plain), F.lit(coded))
    return F.coalesce(out, F.lit(""))


def tag(name: str, value: Column) -> Column:
    return F.concat(F.lit(f"<{name}>"), text(value), F.lit(f"</{name}>"))


def flag(name: str, when: Column) -> Column:
    return F.when(when, F.lit(f"<{name}></{name}>")).otherwise(F.lit(""))


def money(c: str) -> Column:
    return F.col(c).cast("decimal(12,2)")


def day(c: str) -> Column:
    return F.date_format(c, "yyyy-MM-dd")


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _row() -> Column:
    inner = [tag("key", F.col("l_orderkey")), tag("part", F.col("l_partkey")), tag("supp", F.col("l_suppkey")), tag("line", F.col("l_linenumber"))]
    inner += [tag("qty", money("l_quantity")), tag("price", money("l_extendedprice")), tag("discount", money("l_discount")), tag("tax", money("l_tax"))]
    inner += [tag("flag", F.col("l_returnflag")), tag("status", F.col("l_linestatus")), tag("ship", day("l_shipdate"))]
    return F.concat(*inner, flag("returned", F.col("l_returnflag") == "R"), flag("bulk", F.col("l_quantity") >= 50))


def _pieces(spark: SparkSession, rows: list[tuple], width: int) -> DataFrame:
    names = [f"k{i}" for i in range(width)]
    return spark.createDataFrame(rows, ", ".join(f"{n} long" for n in names) + ", payload string")


def _keyed(df: DataFrame, payload: Column, *keys, width: int) -> DataFrame:
    cols = [*keys, *[F.lit(0)] * (width - len(keys))]
    return df.select(*(F.coalesce(c if isinstance(c, Column) else F.lit(c), F.lit(0)).cast("long").alias(f"k{i}") for i, c in enumerate(cols)), payload.alias("payload"))


def _pairs(df: DataFrame, opener: Column, closer: str, *keys, width: int) -> DataFrame:
    """Opener and closer fragments of each row, around all whose keys go on from its own."""
    rows = df.select(*(k.cast("long").alias(f"k{i}") for i, k in enumerate(keys)), opener.alias("opener"))
    ends = F.explode(F.array(F.struct(F.lit(-1).cast("long").alias("at"), F.col("opener").alias("payload")), F.struct(F.lit(END).cast("long").alias("at"), F.lit(closer).alias("payload"))))
    rows = rows.select(*(f"k{i}" for i in range(len(keys))), ends.alias("x"))
    zeros = [F.lit(0).cast("long").alias(f"k{i}") for i in range(len(keys) + 1, width)]
    return rows.select(*(f"k{i}" for i in range(len(keys))), F.col("x.at").alias(f"k{len(keys)}"), *zeros, "x.payload")


def flatrows(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = _table(spark, sf_dir, "lineitem")
    rows = _keyed(li, F.concat(F.lit("<row>"), _row(), F.lit("</row>")), F.col("l_orderkey"), F.col("l_linenumber"), width=2)
    return rows.unionAll(_pieces(spark, [(-1, 0, "<table>"), (END, 0, "</table>")], 2))


def catalog(spark: SparkSession, sf_dir: str, replicate: int = 1) -> DataFrame:
    """Records of every table under one root, kind by kind; replicate: copies of every record."""
    t = lambda n: _table(spark, sf_dir, n)
    col = F.col
    wrap = lambda kind, *inner: F.concat(F.lit(f"<{kind}>"), *inner, F.lit(f"</{kind}>"))
    kinds = [
        (t("customer"), wrap("customer", tag("key", col("c_custkey")), tag("name", col("c_name")), tag("balance", money("c_acctbal")), tag("segment", col("c_mktsegment")), tag("nationkey", col("c_nationkey")), flag("debt", col("c_acctbal") < 0)), "c_custkey"),
        (t("supplier"), wrap("supplier", tag("key", col("s_suppkey")), tag("name", col("s_name")), tag("balance", money("s_acctbal")), tag("nationkey", col("s_nationkey")), flag("debt", col("s_acctbal") < 0)), "s_suppkey"),
        (t("part"), wrap("part", tag("key", col("p_partkey")), tag("name", col("p_name")), tag("brand", col("p_brand")), tag("type", col("p_type")), tag("size", col("p_size")), tag("price", money("p_retailprice"))), "p_partkey"),
        (t("nation"), wrap("nation", tag("key", col("n_nationkey")), tag("name", col("n_name")), tag("regionkey", col("n_regionkey"))), "n_nationkey"),
        (t("region"), wrap("region", tag("key", col("r_regionkey")), tag("name", col("r_name"))), "r_regionkey"),
        (
            t("orders"),
            wrap("order", tag("key", col("o_orderkey")), tag("cust", col("o_custkey")), tag("status", col("o_orderstatus")), tag("total", money("o_totalprice")), tag("date", day("o_orderdate")), tag("priority", col("o_orderpriority")), flag("urgent", col("o_orderpriority") == "1-URGENT"), flag("premium", col("o_totalprice") >= 495000)),
            "o_orderkey",
        ),
        (t("lineitem"), wrap("item", _row()), "l_orderkey"),
    ]
    out = _pieces(spark, [(-1, 0, 0, "<catalog>"), (END, 0, 0, "</catalog>")], 3)
    for i, (df, payload, key) in enumerate(kinds):
        if replicate > 1:
            df = df.withColumn("copy", F.explode(F.sequence(F.lit(1), F.lit(replicate))))
        out = out.unionAll(_keyed(df, payload, i, F.col(key), F.col("copy") if replicate > 1 else 0, width=3))
    return out


def trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """world > region > nation > customer > order > item > part as fragments in document order."""
    t = lambda n: _table(spark, sf_dir, n)
    col, w = F.col, 5
    nations = t("nation").select(col("n_regionkey").alias("r"), col("n_nationkey").alias("n"), "n_name")
    customers = t("customer").join(F.broadcast(nations.select("r", "n")), F.col("c_nationkey") == F.col("n"))  # 25 rows
    places = customers.select("r", "n", col("c_custkey").alias("c"))
    orders = t("orders").join(places, F.col("o_custkey") == F.col("c"))
    spots = orders.select("r", "n", "c", col("o_orderkey").alias("o"))
    items = t("lineitem").join(spots, F.col("l_orderkey") == F.col("o")).join(t("part"), F.col("l_partkey") == F.col("p_partkey"))
    part = F.concat(F.lit("<part>"), tag("key", col("p_partkey")), tag("name", col("p_name")), tag("brand", col("p_brand")), tag("type", col("p_type")), F.lit("</part>"))
    item = F.concat(F.lit("<item>"), tag("line", col("l_linenumber")), tag("qty", money("l_quantity")), tag("price", money("l_extendedprice")), flag("returned", col("l_returnflag") == "R"), flag("bulk", col("l_quantity") >= 50), part, F.lit("</item>"))
    order = F.concat(
        F.lit("<order>"), tag("key", col("o")), tag("status", col("o_orderstatus")), tag("date", day("o_orderdate")), tag("total", money("o_totalprice")), tag("priority", col("o_orderpriority")),
        flag("urgent", col("o_orderpriority") == "1-URGENT"), flag("premium", col("o_totalprice") >= 495000), flag("open", col("o_orderstatus") == "O"),
    )
    customer = F.concat(F.lit("<customer>"), tag("key", col("c")), tag("name", col("c_name")), tag("segment", col("c_mktsegment")), flag("debt", col("c_acctbal") < 0))
    customers = customers.withColumn("c", col("c_custkey"))
    orders = orders.withColumn("o", col("o_orderkey"))
    region = t("region")
    out = _pieces(spark, [(-1, 0, 0, 0, 0, "<world>"), (END, 0, 0, 0, 0, "</world>")], w)
    out = out.unionAll(_pairs(region, F.concat(F.lit("<region>"), tag("name", col("r_name"))), "</region>", col("r_regionkey"), width=w))
    out = out.unionAll(_pairs(nations, F.concat(F.lit("<nation>"), tag("name", col("n_name"))), "</nation>", col("r"), col("n"), width=w))
    out = out.unionAll(_pairs(customers, customer, "</customer>", col("r"), col("n"), col("c"), width=w))
    out = out.unionAll(_pairs(orders, order, "</order>", col("r"), col("n"), col("c"), col("o"), width=w))
    return out.unionAll(_keyed(items, item, col("r"), col("n"), col("c"), col("o"), col("l_linenumber"), width=w))


def _repaired(df: DataFrame, fn) -> DataFrame:
    ship_package(df.sparkSession)

    def run(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([fn(x or "") for x in b.column(1).to_pylist()], pa.string())], names=["doc_id", "payload"])

    return df.mapInArrow(run, "doc_id long, payload string")


def pages(spark: SparkSession, sf_dir: str, repair: str = "leaf_tags") -> DataFrame:
    df = _table(spark, sf_dir, "pages").select(F.col("page_id").alias("doc_id"), F.col("html").alias("payload"))
    leaf, void = frozenset({"meta", "br", "p", "b"}), frozenset({"meta", "br"})
    return _repaired(df, (lambda x: lex.leaf_tags(x, leaf)) if repair == "leaf_tags" else (lambda x: lex.pop_to_match(x, void)))


def library(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = _table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels")
    lines = F.array_join(F.transform(F.split(F.coalesce("text", F.lit("")), "\n"), lambda x: F.concat(F.lit("<line>"), text(x), F.lit("</line>"))), "")
    label = F.when(F.col("toxic").isNotNull(), F.concat(F.lit("<label>"), tag("quality", F.col("quality")), tag("toxic", F.col("toxic")), F.lit("</label>"))).otherwise(F.lit(""))
    whole = F.concat(F.lit("<doc>"), tag("id", F.col("doc_id")), tag("lang", F.col("lang")), tag("source", F.col("source")), F.lit("<body>"), lines, F.lit("</body>"), label, F.lit("</doc>"))
    return docs.join(labels, "doc_id", "left").select("doc_id", whole.alias("payload"))


def feed(spark: SparkSession, sf_dir: str) -> DataFrame:
    ev = _table(spark, sf_dir, "events")
    entry = F.concat(F.lit("<entry>"), tag("id", F.col("event_id")), tag("type", F.col("event_type")), tag("value", F.col("value").cast("decimal(18,4)")), F.lit("<props>"), tag("k", F.get_json_object("props", "$.k")), F.lit("</props></entry>"))
    rows = ev.groupBy("user_id").agg(F.sort_array(F.collect_list(F.struct("event_id", entry.alias("x")))).alias("xs"))
    return rows.select(F.col("user_id").alias("doc_id"), F.concat(F.lit("<feed>"), tag("id", F.col("user_id")), F.array_join("xs.x", ""), F.lit("</feed>")).alias("payload"))


def dialogue_json(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = _table(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("turn", "role", "text"))).alias("turns"))
    return turns.select(F.col("conv_id").alias("doc_id"), F.to_json(F.struct(F.col("conv_id").alias("conv"), "turns")).alias("payload"))


def dialogue(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The JSON documents as the markup that their tokens spell."""
    spell = lambda x: "".join(f"<{s}{n}>{t.replace('&', '&amp;').replace('<', '&lt;').replace('>', '&gt;')}" for s, n, _, _, t in lex.json_tokens(x, "dialogue"))
    return _repaired(dialogue_json(spark, sf_dir), spell)


def threads(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations as markup in which each turn holds the next: a, b and a in turn, an a's text in a c of its own."""
    turns = _table(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("turn", "role", "text"))).alias("turns"))
    opened = F.transform("turns", lambda x, i: F.when(i % 2 == 0, F.concat(F.lit("<a>"), tag("c", x["text"]))).otherwise(F.concat(F.lit("<b>"), text(x["text"]))))
    closed = F.reverse(F.transform("turns", lambda _, i: F.when(i % 2 == 0, "</a>").otherwise("</b>")))
    return turns.select(F.col("conv_id").alias("doc_id"), F.array_join(F.concat(opened, closed), "").alias("payload"))


def vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = _table(spark, sf_dir, "embeddings")
    dims = F.array_join(F.transform("embedding", lambda x: F.concat(F.lit("<dim>"), x.cast("string"), F.lit("</dim>"))), "")
    return df.select(F.col("vec_id").alias("doc_id"), F.concat(F.lit("<vec>"), tag("id", F.col("vec_id")), tag("label", F.col("label")), dims, F.lit("</vec>")).alias("payload"))


def copied(batches, copies: int, most: int = 1 << 24):
    """Sorted (payload, k0, k1) batches of a catalog with the records of each (k0, k1) so many times over, in batches of some ``most`` bytes.

    The root's tags are left alone. Records of one key, however many, are held once and sent ``copies`` times.
    """
    held, key = [], None  # texts of the last key so far, with which the next batch may go on

    def rest():
        one = pa.RecordBatch.from_arrays([pa.concat_arrays(held)], names=["payload"])
        for _ in range(copies if 0 <= key[0] < END else 1):
            yield one

    for b in batches:
        if not b.num_rows:
            continue
        texts, (k0, k1) = b.column(0).cast(pa.string()), (b.column(i).to_numpy() for i in (1, 2))
        cuts = np.concatenate([[0], np.flatnonzero((k0[1:] != k0[:-1]) | (k1[1:] != k1[:-1])) + 1, [len(k0)]])
        if held and key != (int(k0[0]), int(k1[0])):
            yield from rest()
            held = []
        if held:
            held.append(texts[: cuts[1]])
            cuts = cuts[1:]
            if len(cuts) == 1:
                continue
            yield from rest()
        begins, sizes = cuts[:-2], np.diff(cuts)[:-1]
        times = np.where((k0[begins] >= 0) & (k0[begins] < END), copies, 1)
        offsets = np.frombuffer(texts.buffers()[1], np.int32, len(texts) + 1, 4 * texts.offset).astype(np.int64)
        upto = np.cumsum((offsets[begins + sizes] - offsets[begins]) * times) // most
        for part in np.split(np.arange(len(begins)), np.flatnonzero(np.diff(upto)) + 1) if len(begins) else ():
            which = np.repeat(part, times[part])
            n = sizes[which]
            rows = np.repeat(begins[which] - (np.cumsum(n) - n), n) + np.arange(n.sum())
            yield pa.RecordBatch.from_arrays([texts.take(pa.array(rows))], names=["payload"])
        held, key = [texts[cuts[-2] :]], (int(k0[-1]), int(k1[-1]))
    if held:
        yield from rest()


CHUNK_CHARS, SEQ_BITS = 1 << 20, 16  # chunks of a part are numbered in so many bits
PART_CHARS = 1 << 25  # text of a part, or one chunk if that is longer: what a task sorts, and what one row group holds at most


def fragment_chunks(fragments: DataFrame, parts: int, chunk_chars: int = CHUNK_CHARS, broken: bool = False, copies: int = 1) -> DataFrame:
    """(doc_id, chunk_no, text) of one huge document: fragments range-partitioned by their keys and put together.

    There are at least ``parts`` parts, and more where the text is longer than ``PART_CHARS`` a part.
    Equal fragments may share a key: a payload joins the order. Written, since range bounds are sampled anew by each
    run and several phases must see one cut. Chunks end between fragments; ``broken`` ends them at the first tag from ``chunk_chars`` on, inside records.
    copies: of every record of a catalog, as catalog() makes them; they are sorted once and copied where chunks are put together.
    """
    keys = [c for c in fragments.columns if c != "payload"]
    ship_package(fragments.sparkSession)

    def run(batches):
        part, seq, held, size = TaskContext.get().partitionId(), 0, [], 0

        def row():
            if seq >> SEQ_BITS:
                raise ValueError(f"more than {1 << SEQ_BITS} chunks in a part: use more parts or longer chunks")
            return pa.RecordBatch.from_arrays([pa.array([0], pa.int64()), pa.array([(part << SEQ_BITS) + seq], pa.int64()), pa.array([b"".join(held)], pa.string())], names=["doc_id", "chunk_no", "text"])

        for b in copied(batches, copies) if copies > 1 else batches:
            if broken:
                for x in b.column(0).to_pylist():
                    while size + len(x) > chunk_chars and (cut := x.find("<", max(0, chunk_chars - size))) > 0:
                        held.append(x[:cut].encode())
                        yield row()
                        seq, held, size, x = seq + 1, [], 0, x[cut:]
                    held.append(x.encode())
                    size += len(x)
                continue
            # Texts of a column stand one behind another, so those of a chunk are taken as one piece.
            texts = b.column(0).cast(pa.string())
            ends, at = np.cumsum(pc.utf8_length(texts).to_numpy()), 0
            offsets = np.frombuffer(texts.buffers()[1], np.int32, len(texts) + 1, 4 * texts.offset)
            data = memoryview(texts.buffers()[2] or b"")
            while at < len(texts):
                past = int(ends[at - 1]) if at else 0
                last = int(np.searchsorted(ends, past + chunk_chars - size))
                to = min(last + 1, len(texts))
                held.append(bytes(data[offsets[at] : offsets[to]]))
                size += int(ends[to - 1]) - past
                at = to
                if last < len(texts):
                    yield row()
                    seq, held, size = seq + 1, [], 0
        if held:
            yield row()

    # Written first: finding range bounds reads the fragments once more, and would run the joins that make them again.
    size = Observation()
    fragments = materialize(fragments.observe(size, F.sum(F.length("payload")).alias("chars")), "fragments")
    parts = max(parts, -(-copies * (size.get["chars"] or 0) // max(PART_CHARS, chunk_chars)))
    ordered = fragments.repartitionByRange(parts, *keys).sortWithinPartitions(*keys, "payload").select("payload", *(keys[:2] if copies > 1 else ()))
    out = materialize(ordered.mapInArrow(run, "doc_id long, chunk_no long, text string"), "chunks", group_rows=max(1, PART_CHARS // chunk_chars))
    release(fragments)
    return out


def document_chunks(docs: DataFrame, tags_a_chunk: int) -> DataFrame:
    """(doc_id, chunk_no, text) of many documents, cut before every tags_a_chunk-th tag."""
    ship_package(docs.sparkSession)

    def run(batches):
        for b in batches:
            for doc, x in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                at = [m.start() for m in lex.TAG.finditer(x or "")]
                cuts = [0, *at[tags_a_chunk::tags_a_chunk], len(x or "")]
                texts = [x[i:j] for i, j in zip(cuts, cuts[1:])] if x else [""]
                yield pa.RecordBatch.from_arrays([pa.array([doc] * len(texts), pa.int64()), pa.array(range(len(texts)), pa.int64()), pa.array(texts, pa.string())], names=["doc_id", "chunk_no", "text"])

    return docs.select("doc_id", "payload").mapInArrow(run, "doc_id long, chunk_no long, text string")
