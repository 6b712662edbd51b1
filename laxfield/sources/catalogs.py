"""Two-source catalogs out of the given tables, as long tables of values and terms."""

from __future__ import annotations

from collections.abc import Callable, Iterable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window

from laxfield.operators.model import KEYS, WORD_BREAK, has_token, to_terms, to_words, tokens, tokens_of_many
from laxfield.operators.textjoin import similar_texts
from laxfield.sources.index import scratch

#: Attributes that hold dates; every other attribute is text.
DATES = ("placed", "year", "shipped")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


@dataclass
class Side:
    """A catalog's entities as rows of a table, with the lists of values of each attribute as columns of it."""

    df: DataFrame
    source: str
    etype: str
    entity: Column
    attrs: dict[str, Column]

    @property
    def cells(self) -> DataFrame:
        return _cells(self.df, self.source, self.etype, self.entity, **self.attrs)

    def bags(self, attrs: Iterable[str], pattern: str) -> DataFrame:
        """(entity_id, words): all words of some attributes, with repeats, of the entities that have any."""
        some = [self.attrs[a] for a in attrs]
        if not some:
            return self.df.select(self.entity.alias("entity_id"), F.array().cast("array<string>").alias("words")).filter("false")
        each = [F.flatten(F.transform(_present(vs), lambda v: tokens_of_many(v, pattern))) for vs in some]
        return self.df.filter(self._any(some, lambda v: has_token(v, pattern))).select(self.entity.alias("entity_id"), F.concat(*each).alias("words"))

    def census(self, pattern: str) -> tuple[int, int]:
        """How many entities have a value, and how many a word."""
        every = list(self.attrs.values())
        return tuple(self.df.agg(F.count_if(self._any(every, F.isnotnull)), F.count_if(self._any(every, lambda v: has_token(v, pattern)))).first())

    @staticmethod
    def _any(attrs: list[Column], holds: Callable[[Column], Column]) -> Column:
        return reduce(Column.__or__, [F.exists(_present(vs), holds) for vs in attrs])


@dataclass
class Catalog:
    """``left`` is asked, ``right`` is searched; ``truth`` has the real twins (l_id, r_id)."""

    name: str
    left: str
    right: str
    cells: DataFrame  # (source, etype, entity_id, attr, vs): the values of an attribute as a list
    truth: DataFrame
    lefts: DataFrame  # (l_id): every left entity, perhaps with some that have no values
    build: Callable[[DataFrame], Catalog]
    pattern: str = WORD_BREAK
    min_selectivity: float = 0.05  # of attributes that pre-selection looks at
    sides: tuple[Side, ...] = ()  # left and right, if each entity is known to be one row: what is counted by entity needs no gathering then
    keep: Callable[[], Catalog] | None = None  # the same, its joins done once and read from a file
    find_truth: Callable[[], DataFrame] | None = None  # ``truth`` of all entities by another way, which runs jobs when it's asked

    @property
    def values(self) -> DataFrame:
        return _each(self.cells)

    @property
    def terms(self) -> DataFrame:
        return to_terms(self.values, self.pattern)

    @property
    def words(self) -> DataFrame:
        """As ``terms``, a row for each word: for whatever gathers or looks up words itself."""
        return to_words(self.values, self.pattern)

    @property
    def held(self) -> DataFrame:
        """As ``words``, but a row for each distinct word of a cell: for whatever only asks whether an entity holds a word."""
        return self.word_sets.select(*KEYS, F.explode("words").alias("term")).withColumn("tf", F.lit(1).cast("long"))

    @property
    def word_sets(self) -> DataFrame:
        """The distinct words of each cell as one list (words)."""
        found = F.array_distinct(F.flatten(F.transform(F.filter("vs", lambda v: v.isNotNull()), lambda v: tokens(v, self.pattern))))
        return self.cells.select(*KEYS, found.alias("words"))

    def of(self, ids: DataFrame) -> Catalog:
        """The same with the values of the entities of ``ids`` (entity_id) alone and the twins of the left ones. The tables are filtered
        as they are read; ``ids`` is broadcast, so it's meant for what a parameter bounds, such as candidates."""
        return self.build(F.broadcast(ids.select("entity_id").distinct()))


def _present(vs: Column) -> Column:
    return F.coalesce(F.filter(vs.cast("array<string>"), F.isnotnull), F.array().cast("array<string>"))


def _among(df: DataFrame, entity: Column, only: DataFrame | None) -> DataFrame:
    return df if only is None else df.join(F.broadcast(only.select(F.col("entity_id").alias("_of"))), entity == F.col("_of"), "left_semi")


def _cells(df: DataFrame, source: str, etype: str, entity: Column, **attrs: Column) -> DataFrame:
    """One row for each entity and attribute, with the list of its values."""
    cells = F.array(*[F.struct(F.lit(a).alias("attr"), (c if isinstance(c, Column) else F.col(c)).cast("array<string>").alias("vs")) for a, c in attrs.items()])
    rows = df.select(entity.alias("entity_id"), F.explode(cells).alias("c"))
    return rows.select(F.lit(source).alias("source"), F.lit(etype).alias("etype"), "entity_id", F.col("c.attr").alias("attr"), F.col("c.vs").alias("vs"))


def _each(cells: DataFrame) -> DataFrame:
    """One row for each attribute and value; a list gives a row for each member."""
    return cells.select(*KEYS, F.explode("vs").alias("value")).filter("value is not null")


#: Parts up to which their keys are broadcast, and kinds of parts (name, brand and type) up to which their names are.
SMALL_PARTS, SMALL_KINDS = 2_000_000, 100_000
_ITEM = ("s_name", "s_nation", "p_name", "p_brand", "p_type")


def _parts_of_all(lines: DataFrame, part: DataFrame, seller: DataFrame) -> DataFrame:
    """Lines with what they name. They are moved once, by order, as keys alone; parts are looked up there, by key their kind and by kind its names."""
    kind = [F.col(c) for c in ("p_name", "p_brand", "p_type")]
    kinds = part.groupBy(*kind).agg(F.min("p_partkey").alias("kind"))
    if part.count() > SMALL_PARTS or kinds.count() > SMALL_KINDS:
        return lines.join(part, F.col("l_partkey") == F.col("p_partkey")).join(seller, F.col("l_suppkey") == F.col("s_suppkey"))
    same = [F.col(f"a.{c}").eqNullSafe(F.col(f"b.{c}")) for c in ("p_name", "p_brand", "p_type")]
    known = part.alias("a").join(kinds.alias("b"), same).filter("p_partkey is not null").select("p_partkey", F.col("kind").alias("of_kind"))
    moved = lines.repartition("l_orderkey").join(F.broadcast(known), F.col("l_partkey") == F.col("p_partkey")).join(F.broadcast(kinds.filter("kind is not null")), F.col("of_kind") == F.col("kind"))
    return moved.join(seller, F.col("l_suppkey") == F.col("s_suppkey"))


def keep_orders(spark: SparkSession, sf_dir: str, sparse: bool) -> Catalog:
    """The catalogs from a file with a row for each order, written once; the lists of names in it take less room than one more move of the lines."""
    base, path = order_base(spark, sf_dir, whole=True), scratch(spark, "orders")
    names = ("o_orderkey", "o_orderdate", "o_orderpriority", "o_orderstatus", "c_name", "n_name", "c_mktsegment", *_ITEM, "refs", "shipped")
    base.select(*names, F.count(F.lit(1)).over(Window.partitionBy("o_orderkey")).alias("rows")).write.parquet(path)
    kept = spark.read.parquet(path)
    return order_catalogs(spark, sf_dir, sparse, base=kept.drop("rows"), single=kept.filter("rows > 1").isEmpty())


def order_base(spark: SparkSession, sf_dir: str, keys: DataFrame | None = None, whole: bool = False) -> DataFrame:
    """One row for each order that has lines, with the sets of what its lines name; ``keys``: (key), the orders wanted; ``whole``: to be gone through to the end."""
    t = {n: load(spark, sf_dir, n) for n in ("orders", "customer", "nation", "lineitem", "part", "supplier")}
    if keys is not None:
        for n, c in (("orders", "o_orderkey"), ("lineitem", "l_orderkey")):
            t[n] = t[n].join(keys, F.col(c) == keys["key"], "left_semi")
    seller = t["supplier"].join(F.broadcast(t["nation"]), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "s_name", F.col("n_name").alias("s_nation"))
    part = t["part"].select("p_partkey", "p_name", "p_brand", "p_type")
    line = t["lineitem"].select("l_orderkey", "l_partkey", "l_suppkey", "l_shipdate")
    line = _parts_of_all(line, part, F.broadcast(seller) if seller.count() <= SMALL_KINDS else seller) if whole else line.join(part, F.col("l_partkey") == F.col("p_partkey")).join(seller, F.col("l_suppkey") == F.col("s_suppkey"))
    ref = F.lpad(F.col("l_partkey").cast("string"), 9, "0").alias("refs")
    shipped = F.date_format(F.max("l_shipdate"), "yyyy-MM-dd").alias("shipped")
    if whole:  # one list of what a line names takes a third of the time of a set for each column
        line = line.groupBy("l_orderkey").agg(F.collect_list(F.struct(*_ITEM, ref)).alias("x"), shipped)
        line = line.select("l_orderkey", *[F.array_compact(F.array_distinct(F.col(f"x.{c}"))).alias(c) for c in (*_ITEM, "refs")], "shipped")
    else:
        line = line.groupBy("l_orderkey").agg(*[F.collect_set(c).alias(c) for c in _ITEM], F.collect_set(ref).alias("refs"), shipped)
    buyer = t["customer"].join(F.broadcast(t["nation"]), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "c_name", "n_name", "c_mktsegment")
    return t["orders"].join(buyer, F.col("o_custkey") == F.col("c_custkey")).join(line, F.col("o_orderkey") == F.col("l_orderkey"))


def order_catalogs(spark: SparkSession, sf_dir: str, sparse: bool = False, only: DataFrame | None = None, base: DataFrame | None = None, single: bool = False) -> Catalog:
    """``base``: what ``order_base`` gives, if it's at hand; ``single``: no order is in it twice."""
    kept = base
    keys = None if only is None else F.broadcast(only.select(F.expr("substring(entity_id, 2)").cast("long").alias("key")).distinct())
    if base is None:
        base = order_base(spark, sf_dir, keys)
    elif keys is not None:
        base = base.join(keys, F.col("o_orderkey") == keys["key"], "left_semi")
    key, date = F.col("o_orderkey"), F.date_format("o_orderdate", "yyyy-MM-dd")
    ledger = _among(base.filter(key % 10 < 6), F.concat(F.lit("L"), key), only)
    shop = _among(base.filter(key % 10 >= 4), F.concat(F.lit("S"), key), only)
    goods = F.col("p_name") if sparse else F.array_union("p_name", "p_type")
    left = Side(ledger, "ledger", "order", F.concat(F.lit("L"), key), dict(buyer=F.array("c_name"), vendors=F.col("s_name"), goods=goods, urgency=F.array("o_orderpriority"), placed=F.array(date), state=F.array("o_orderstatus")))
    more = {} if sparse else {"origin": F.col("s_nation"), "kinds": F.col("p_type"), "refs": F.col("refs")}
    right = Side(shop, "shop", "order", F.concat(F.lit("S"), key), dict(
        party=F.array_distinct(F.array("c_name", "n_name", "c_mktsegment")),
        sellers=F.slice(F.array_sort("s_name"), 1, 2) if sparse else F.col("s_name"),
        items=F.array_union("p_name", "p_brand"),
        prio=F.split("o_orderpriority", "-") if sparse else F.array("o_orderpriority"),
        year=F.array(F.year("o_orderdate").cast("string")), shipped=F.array("shipped"), **more,
    ))
    truth = base.filter((key % 10).isin(4, 5)).select(F.concat(F.lit("L"), key).alias("l_id"), F.concat(F.lit("S"), key).alias("r_id"))
    truth = _among(truth, F.col("l_id"), only)
    lefts = load(spark, sf_dir, "orders").filter("o_orderkey % 10 < 6").select(F.concat(F.lit("L"), "o_orderkey").alias("l_id"))
    build = lambda ids: order_catalogs(spark, sf_dir, sparse, ids, kept, single)
    return Catalog(
        "ORD-sparse" if sparse else "ORD", "ledger", "shop", left.cells.unionByName(right.cells), truth, lefts, build, r"[ ]+" if sparse else WORD_BREAK, 0.002,
        (left, right) if single else (), lambda: keep_orders(spark, sf_dir, sparse),
    )


def _grams(words: Column, n: int = 3) -> Column:
    last = F.size(words) - n
    starts = F.when(last >= 0, F.sequence(F.lit(0), last)).otherwise(F.array().cast("array<int>"))
    return F.array_distinct(F.transform(starts, lambda i: F.concat_ws(" ", *[F.get(words, i + k) for k in range(n)])))


def each_gram(df: DataFrame, words: str, n: int = 3) -> DataFrame:
    """A row for each distinct run of ``n`` words (g) with the number of them (n); ``words`` is dropped.

    The outer explode and a size that is never null keep the optimizer from adding tests of the runs below this
    projection, where the words would be split again for each place of a text.
    """
    runs = df.withColumn("g", _grams(F.col(words), n)).withColumn("n", F.coalesce(F.size("g"), F.lit(0))).drop(words)
    return runs.withColumn("g", F.explode_outer("g")).filter("g is not null")


def _cut(words: str, first: int, n: int | None = None) -> Column:
    """Words from ``first`` (1-based), or the last ones when negative, as one value."""
    w = F.col(words)
    part = F.slice(w, F.greatest(F.lit(1), F.size(w) + first + 1), -first) if first < 0 else F.slice(w, first, n or 1_000_000_000)
    return F.array(F.nullif(F.array_join(part, " "), F.lit("")))


def document_catalogs(spark: SparkSession, sf_dir: str, only: DataFrame | None = None) -> Catalog:
    docs = load(spark, sf_dir, "documents").select("doc_id", "lang", "source", "text", tokens(F.col("text")).alias("w")).withColumn("even", F.regexp_extract("source", r"(\d+)", 1).cast("int") % 2 == 0)
    marks = load(spark, sf_dir, "labels").groupBy("doc_id").agg(F.max("quality").alias("q"), F.max("toxic").alias("x"))
    own = _among(docs.filter("even"), F.concat(F.lit("A"), "doc_id"), only)
    rated = own.select("doc_id").join(marks, "doc_id")  # ids meet the labels, texts don't
    flag = lambda c: F.array(F.when(F.col(c) == 1, "true").when(F.col(c) == 0, "false"))
    left = _cells(
        own, "archive", "document", F.concat(F.lit("A"), "doc_id"),
        headline=_cut("w", 1, 8), digest=_cut("w", 1, 40), content=_cut("w", 1), tongue=F.array("lang"),
        band=F.array(F.floor(F.size("w") / 50).cast("string")),
    ).unionByName(_cells(rated, "archive", "document", F.concat(F.lit("A"), "doc_id"), **{"ISA-quality": flag("q"), "ISA-toxic": flag("x")}))
    right = _cells(
        _among(docs.filter("not even"), F.concat(F.lit("F"), "doc_id"), only), "feed", "document", F.concat(F.lit("F"), "doc_id"),
        title=_cut("w", 1, 12), ending=_cut("w", -20), body=_cut("w", 13), language=F.array("lang"), kb=F.array(F.floor(F.length("text") / 500).cast("string")),
    )
    a = each_gram(own.select("doc_id", "w"), "w")
    b = each_gram(docs.filter("not even").select("doc_id", "w"), "w").select(F.col("doc_id").alias("other"), F.col("n").alias("m"), "g")
    both = (a if only is None else F.broadcast(a)).join(b, "g").groupBy("doc_id", "other", "n", "m").count().filter("count >= 0.5 * (n + m - count)")
    truth = both.select(F.concat(F.lit("A"), "doc_id").alias("l_id"), F.concat(F.lit("F"), "other").alias("r_id"))
    lefts = docs.filter("even").select(F.concat(F.lit("A"), "doc_id").alias("l_id"))
    find = None if only is not None else lambda: _document_twins(spark, docs)
    return Catalog("DOC", "archive", "feed", left.unionByName(right), truth, lefts, lambda ids: document_catalogs(spark, sf_dir, ids), find_truth=find)


def _document_twins(spark: SparkSession, docs: DataFrame) -> DataFrame:
    """The real twins among all documents: no row for each run of words that two of them share."""
    texts = docs.filter("even is not null").select(F.col("doc_id").alias("id"), F.when(F.col("even"), 0).otherwise(1).alias("side"), F.col("w").alias("words"))
    about = docs.agg(F.sum(F.length("text"))).first()[0] or 0
    found = similar_texts(texts, 0.5, lambda what: scratch(spark, what), about // 6)
    return found.select(F.concat(F.lit("A"), "l").alias("l_id"), F.concat(F.lit("F"), "r").alias("r_id"))


def html_field(html: Column, pattern: str) -> Column:
    inner = F.regexp_extract(html, pattern, 1)
    bare = F.regexp_replace(F.regexp_replace(inner, r"<[^>]*>", " "), r"&[a-zA-Z#0-9]+;", " ")
    return F.trim(F.regexp_replace(bare, r"\s+", " "))


#: Fixed patterns of the fields of a page.
FIELDS = {tag: rf"(?s)<{tag}>(.*?)</{tag}>" for tag in ("title", "h1", "article", "nav", "footer")}


def page_fields(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = load(spark, sf_dir, "pages")
    return pages.select(
        "page_id",
        *[html_field(F.col("html"), p).alias(f) for f, p in FIELDS.items()],
        F.regexp_extract("html", r'<html lang="([^"]*)"', 1).alias("lang"),
        F.regexp_extract("url", r"^[a-z]+://([^/?#]+)", 1).alias("host"),
    )


def web_catalogs(spark: SparkSession, sf_dir: str, only: DataFrame | None = None) -> Catalog:
    every = page_fields(spark, sf_dir)
    pages = _among(every, F.concat(F.lit("P"), "page_id"), only)
    one = {f: F.array(F.nullif(F.col(f), F.lit(""))) for f in (*FIELDS, "lang", "host")}
    left = _cells(pages, "site", "page", F.concat(F.lit("P"), "page_id"), **one)
    docs = load(spark, sf_dir, "documents").select("doc_id", "lang", "source", tokens(F.col("text")).alias("w"))
    right = _cells(
        _among(docs, F.concat(F.lit("D"), "doc_id"), only), "text", "document", F.concat(F.lit("D"), "doc_id"),
        headline=_cut("w", 1, 8), digest=_cut("w", 1, 40), content=_cut("w", 1), tail=_cut("w", -20), tongue=F.array("lang"), origin=F.array("source"),
    )
    a = each_gram(pages.select("page_id", tokens(F.col("article")).alias("w")), "w")
    b = each_gram(docs.select("doc_id", "w"), "w").drop("n")
    both = (a if only is None else F.broadcast(a)).join(b, "g").groupBy("page_id", "doc_id", "n").count().filter("count >= 0.8 * n")
    truth = both.select(F.concat(F.lit("P"), "page_id").alias("l_id"), F.concat(F.lit("D"), "doc_id").alias("r_id"))
    lefts = every.select(F.concat(F.lit("P"), "page_id").alias("l_id"))
    return Catalog("WEB", "site", "text", left.unionByName(right), truth, lefts, lambda ids: web_catalogs(spark, sf_dir, ids))


def order_keys(spark: SparkSession, sf_dir: str, keys: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """Distinct (o_orderkey, o_custkey) of orders with lines, and (l_orderkey, l_suppkey); ``keys``: (key), the orders wanted, a broadcast table."""
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey")
    if keys is None:
        lines = lines.repartition("l_orderkey")  # moved once for both uses
    else:
        orders, lines = (x.join(keys, x[x.columns[0]] == keys["key"], "left_semi") for x in (orders, lines))
    lines = lines.distinct()
    return orders.join(lines.select("l_orderkey").distinct(), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").distinct(), lines


def order_links(spark: SparkSession, sf_dir: str, only: DataFrame | None = None) -> DataFrame:
    """Relationships of both order catalogs: (source, etype, entity_id, rel, target_etype, target_id). ``only``: (entity_id), the orders wanted, a table that a parameter bounds."""
    keys = None if only is None else F.broadcast(only.select(F.expr("substring(entity_id, 2)").cast("long").alias("key")).distinct())
    orders, lines = order_keys(spark, sf_dir, keys)
    parts = []
    for source, pre, own, rel_c, rel_s, c, s in (("ledger", "L", lambda k: k % 10 < 6, "buys", "sold_by", "LC", "LS"), ("shop", "S", lambda k: k % 10 >= 4, "for_party", "from", "SC", "SS")):
        for df, key, target, rel, etype, tag in ((orders, "o_orderkey", "o_custkey", rel_c, "customer", c), (lines, "l_orderkey", "l_suppkey", rel_s, "supplier", s)):
            parts.append(
                df.filter(own(F.col(key))).select(
                    F.lit(source).alias("source"), F.lit("order").alias("etype"), F.concat(F.lit(pre), key).alias("entity_id"),
                    F.lit(rel).alias("rel"), F.lit(etype).alias("target_etype"), F.concat(F.lit(tag), target).alias("target_id"),
                )
            )
    return _among(reduce(DataFrame.unionByName, parts), F.col("entity_id"), only)


def count_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(source, rel, target_etype, target_id, n): to how many orders a relationship ties a customer or supplier, without a row for each order."""
    orders, lines = order_keys(spark, sf_dir)
    parts = []
    for df, key, target, etype, rels, tags in ((orders, "o_orderkey", "o_custkey", "customer", ("buys", "for_party"), ("LC", "SC")), (lines, "l_orderkey", "l_suppkey", "supplier", ("sold_by", "from"), ("LS", "SS"))):
        k = F.col(key) % 10
        per = df.groupBy(target).agg(F.count_if(k < 6).alias("l"), F.count_if(k >= 4).alias("s"))
        for source, n, rel, tag in zip(("ledger", "shop"), "ls", rels, tags):
            parts.append(per.filter(F.col(n) > 0).select(F.lit(source).alias("source"), F.lit(rel).alias("rel"), F.lit(etype).alias("target_etype"), F.concat(F.lit(tag), target).alias("target_id"), F.col(n).alias("n")))
    return reduce(DataFrame.unionByName, parts)


def party_values(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _each(party_cells(spark, sf_dir))


def party_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers and suppliers of both catalogs; the shop names its attributes otherwise."""
    nation = F.broadcast(load(spark, sf_dir, "nation").select("n_nationkey", "n_name"))
    cust = load(spark, sf_dir, "customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey"))
    supp = load(spark, sf_dir, "supplier").join(nation, F.col("s_nationkey") == F.col("n_nationkey"))
    a = lambda c: F.array(c)
    return reduce(
        DataFrame.unionByName,
        [
            _cells(cust, "ledger", "customer", F.concat(F.lit("LC"), "c_custkey"), name=a("c_name"), market=a("c_mktsegment"), country=a("n_name")),
            _cells(supp, "ledger", "supplier", F.concat(F.lit("LS"), "s_suppkey"), name=a("s_name"), country=a("n_name")),
            _cells(cust, "shop", "customer", F.concat(F.lit("SC"), "c_custkey"), label=a("c_name"), segment=a("c_mktsegment"), home=a("n_name")),
            _cells(supp, "shop", "supplier", F.concat(F.lit("SS"), "s_suppkey"), label=a("s_name"), home=a("n_name")),
        ],
    )


def party_catalogs(spark: SparkSession, sf_dir: str, only: DataFrame | None = None) -> Catalog:
    """Customers and suppliers, the entities that orders lead to, as a pair of catalogs of their own."""
    ids = [load(spark, sf_dir, t).select(F.concat(F.lit(f"L{k}"), c).alias("l_id"), F.concat(F.lit(f"S{k}"), c).alias("r_id")) for t, c, k in (("customer", "c_custkey", "C"), ("supplier", "s_suppkey", "S"))]
    truth = ids[0].unionByName(ids[1])
    cells = _among(party_cells(spark, sf_dir), F.col("entity_id"), only)
    return Catalog("PARTY", "ledger", "shop", cells, _among(truth, F.col("l_id"), only), truth.select("l_id"), lambda ids: party_catalogs(spark, sf_dir, ids))


CATALOGS = {"ORD": order_catalogs, "DOC": document_catalogs, "WEB": web_catalogs, "PARTY": party_catalogs, "ORD-sparse": lambda s, d: order_catalogs(s, d, True)}
