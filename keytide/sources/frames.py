"""The relations of the experiments, each as one text that Spark and DuckDB read alike, and their update splits."""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keytide.plans.catalog import Catalog, coded

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


@dataclass(frozen=True)
class Frame:
    """`query` names its tables in braces; `attributes` are in bit order; `split` is the whole-number key that updates are dealt by."""

    name: str
    query: str
    attributes: tuple[str, ...]
    split: str
    keyed: bool = True

    @property
    def catalog(self) -> Catalog:
        return Catalog(self.attributes)

    def read(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        used = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in TABLES if f"{{{t}}}" in self.query}
        return spark.sql(self.query, **used)

    def rows(self, spark: SparkSession, sf_dir: str, where: str = "TRUE") -> DataFrame:
        """Coded rows; without a key the id is a hash of the content and the split key."""
        df = self.read(spark, sf_dir).withColumn("_split", F.expr(self.split).cast("long")).filter(in_longs(where))
        key = "_split" if self.keyed else "_id"
        if not self.keyed:
            df = df.withColumn("_id", F.xxhash64("_split", *self.attributes))
        return coded(df, self.catalog, key)

    @property
    def sql(self) -> str:
        """For DuckDB: a subquery with the attributes and _split."""
        text = re.sub(r"\{(\w+)\}", r"\1", self.query)
        return f"(SELECT *, CAST({self.split} AS BIGINT) AS _split FROM ({text}) _q)"


def whole(name: str, table: str, attributes: str, split: str, where: str = "") -> Frame:
    cols = tuple(attributes.split())
    return Frame(name, f"SELECT * FROM {{{table}}} {where}".strip(), cols, split)


LINE_KEY = "((l_orderkey * 31 + l_partkey) * 31 + l_suppkey) * 7 + l_linenumber"
LINE = "l_orderkey l_partkey l_suppkey l_linenumber l_quantity l_extendedprice l_discount l_tax l_returnflag l_linestatus l_shipdate"
STAR = "l_orderkey l_linenumber l_quantity l_discount l_tax l_returnflag l_linestatus o_custkey o_orderstatus o_orderdate o_orderpriority c_nationkey c_mktsegment l_suppkey s_nationkey l_shipdate"
STAR_JOIN = "{lineitem} JOIN {orders} ON l_orderkey = o_orderkey JOIN {customer} ON o_custkey = c_custkey JOIN {supplier} ON l_suppkey = s_suppkey"

FRAMES = {
    f.name: f
    for f in (
        Frame("nat5", "SELECT * FROM {nation} JOIN {region} ON n_regionkey = r_regionkey", ("n_nationkey", "n_name", "n_regionkey", "r_regionkey", "r_name"), "n_nationkey"),
        whole("sup4", "supplier", "s_suppkey s_name s_nationkey s_acctbal", "s_suppkey"),
        whole("cust5", "customer", "c_custkey c_name c_nationkey c_acctbal c_mktsegment", "c_custkey"),
        whole("part6", "part", "p_partkey p_name p_brand p_type p_size p_retailprice", "p_partkey"),
        whole("part4nokey", "part", "p_name p_brand p_type p_size", "p_partkey"),
        Frame("nulls6", "SELECT p_partkey, p_name, p_brand, nullif(p_type, 'ECONOMY') AS p_type, nullif(p_size, 1) AS p_size, p_retailprice FROM {part}", ("p_partkey", "p_name", "p_brand", "p_type", "p_size", "p_retailprice"), "p_partkey"),
        whole("ord6", "orders", "o_orderkey o_custkey o_orderstatus o_totalprice o_orderdate o_orderpriority", "o_orderkey"),
        whole("ev6", "events", "event_id ts user_id event_type value props", "event_id"),
        Frame("ev5h", "SELECT event_id, user_id, event_type, value, date_trunc('hour', ts) AS hour, props FROM {events}", ("user_id", "event_type", "value", "hour", "props"), "event_id"),
        whole("doc5", "documents", "doc_id text lang source n_chars", "doc_id"),
        Frame("lab6", "SELECT l.doc_id, quality, toxic, lang, source, n_chars FROM {labels} l JOIN {documents} d ON l.doc_id = d.doc_id", ("doc_id", "quality", "toxic", "lang", "source", "n_chars"), "doc_id"),
        whole("conv4", "conversations", "conv_id turn role text", "conv_id * 1000 + turn"),
        whole("pages3", "pages", "page_id url html", "page_id"),
        Frame("li11", "SELECT * FROM {lineitem}", tuple(LINE.split()), LINE_KEY, keyed=False),
        Frame("star16", f"SELECT * FROM {STAR_JOIN}", tuple(STAR.split()), LINE_KEY, keyed=False),
    )
}


def star(width: int, below: int | None = None) -> Frame:
    """The first `width` attributes of the joined star; `below` cuts a fixture for tests."""
    cut = "" if below is None else f" WHERE l_orderkey < {below}"
    return Frame(f"star{width}", f"SELECT * FROM {STAR_JOIN}{cut}", tuple(STAR.split()[:width]), LINE_KEY, keyed=False)


def embedding(width: int) -> Frame:
    """width - 1 binned dimensions and the label; Spark only."""
    dims = ", ".join(f"round(4 * embedding[{i}]) AS d{i}" for i in range(width - 1))
    return Frame(f"emb{width}", f"SELECT vec_id, {dims}, label FROM {{embeddings}}", (*(f"d{i}" for i in range(width - 1)), "label"), "vec_id")


# The arithmetic of the splits, the same in both engines.
DEAL = "((_split * 2654435761) % 4294967296) % 1000"
DEAL2 = "(((_split * 40503) + 12345) % 65536) % 1000"


def in_longs(where: str) -> str:
    """The same dealing for Spark. The product passes a long for the lines of more than some 500,000 orders, and decimals take microseconds
    a row: a key of zero or more is multiplied by halves of its last 32 bits, any other as a decimal."""
    rest = "(_split % 4294967296)"
    quick = f"((({rest} DIV 65536) * 2654435761 % 65536) * 65536 + ({rest} % 65536) * 2654435761) % 4294967296 % 1000"
    quick2 = "((_split % 65536) * 40503 + 12345) % 65536 % 1000"
    for text, short in ((DEAL, quick), (DEAL2, quick2)):
        exact = text.replace("_split", "CAST(_split AS DECIMAL(20,0))")
        where = where.replace(text, f"IF(_split >= 0, {short}, CAST({exact} AS LONG))")
    return where


@dataclass(frozen=True)
class Split:
    """r is `begin` thousandths; `ins` thousandths of the table come; of both, `dels` thousandths go."""

    ins: int
    dels: int
    begin: int = 800

    @property
    def start(self) -> str:
        return f"{DEAL} < {self.begin}"

    @property
    def inserted(self) -> str:
        return f"{DEAL} >= {self.begin} AND {DEAL} < {self.begin + self.ins}"

    @property
    def deleted(self) -> str:
        return f"{DEAL} < {self.begin + self.ins} AND {DEAL2} < {self.dels}"

    @property
    def after(self) -> str:
        return f"{DEAL} < {self.begin + self.ins} AND {DEAL2} >= {self.dels}"

    @classmethod
    def of(cls, ratio: float, lam: float) -> Split:
        """From |changes| / |r| and the share of deletes among them."""
        ins = min(200, round(800 * ratio * (1 - lam)))
        return cls(ins, round(1000 * 800 * ratio * lam / (800 + ins)))


RATIOS = {10: Split(53, 31), 20: Split(107, 59), 30: Split(160, 83)}
