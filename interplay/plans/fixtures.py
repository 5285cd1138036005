"""Feature fixtures on the given tables, as SQL texts that Spark and an oracle engine both read."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.layout import Dataset, bind, inline_codes
from ..sources.encoders import FeatureSpec, date_after, equals, has_word, json_flag, one_of, parity, threshold, xor_of
from ..sources.tables import table

#: The running example, 20 rows of 11 features, bit 0 being feature 1.
EXAMPLE = (1056, 1032, 963, 1387, 1674, 1352, 669, 1253, 1000, 1610, 650, 1448, 598, 789, 1067, 661, 40, 1387, 597, 328)

QTY, DISC, TAX = threshold("l_quantity", ">", 25), threshold("l_discount", ">=", 0.055), threshold("l_tax", ">=", 0.045)
STATUS, RET, PRICE = equals("l_linestatus", "O"), equals("l_returnflag", "R"), threshold("l_extendedprice", ">", 53000)
LINE, SHIP, ODD, SUPP = parity("l_linenumber"), date_after("l_shipdate", "1998-05-24"), parity("l_quantity"), parity("l_suppkey")
NOISE = "((l_orderkey * 31 + l_linenumber * 17 + l_partkey) % 50 = 0)"
LINE_BITS = [
    ("qty", QTY), ("disc", DISC), ("tax", TAX), ("status", STATUS), ("ret", RET), ("price", PRICE), ("line", LINE), ("ship", SHIP), ("oddqty", ODD), ("supp", SUPP),
    ("p3", xor_of(QTY, STATUS, NOISE)), ("p4", xor_of(DISC, PRICE, SHIP, NOISE)), ("p5", xor_of(TAX, LINE, ODD, SUPP, NOISE)),
]
PLANTED = (1033, 2210, 4932)
WORDS = ("the", "and", "that", "was", "for", "with", "this", "are", "from")
KINDS = ("view", "click", "signup", "purchase", "error")


def word_bits(matches: str = "regexp_like") -> list[tuple[str, str]]:
    return [(w, has_word("text", w, matches)) for w in WORDS] + [("en", equals("lang", "en"))]


def class_label() -> str:
    """Two parities as a class of four."""
    return f"(CASE WHEN {xor_of(QTY, STATUS, NOISE)} THEN 1 ELSE 0 END + CASE WHEN {xor_of(DISC, PRICE)} THEN 2 ELSE 0 END)"


def ladder_bits() -> list[tuple[str, str]]:
    return [(f"q{t}", threshold("l_quantity", ">", t)) for t in (22, 24, 25, 26, 28)] + [(f"e{t}", threshold("l_extendedprice / 2100", ">", t)) for t in (22, 24, 25, 26, 28)] + [(f"d{t}", threshold("l_discount * 500", ">", t)) for t in (22, 27)]


STAR_BITS = [
    ("filled", equals("o_orderstatus", "F")), ("costly", threshold("o_totalprice", ">", 250000)), ("urgent", one_of("o_orderpriority", ["1-URGENT", "2-HIGH"])),
    ("rich", threshold("c_acctbal", ">", 4500)), ("segment", one_of("c_mktsegment", ["BUILDING", "MACHINERY"])), ("region", "(n_regionkey % 2 = 1)"),
    ("large", threshold("p_size", ">", 25)), ("kind", one_of("p_type", ["ECONOMY", "LARGE", "MEDIUM"])), ("supplier", threshold("s_acctbal", ">", 4500)),
]
PRIORITIES = ("1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW")
PRIORITY = "(CASE " + " ".join(f"WHEN o_orderpriority = '{p}' THEN {i}" for i, p in enumerate(PRIORITIES)) + " ELSE 5 END)"
STAR_FROM = """lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey
 JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey"""


def _specs(bits: list[tuple[str, str]]) -> list[FeatureSpec]:
    return [FeatureSpec(n, e, position=float(i)) for i, (n, e) in enumerate(bits)]


def example(spark: SparkSession) -> Dataset:
    return inline_codes(spark, EXAMPLE, [f"f{i}" for i in range(1, 12)])


def lines(spark: SparkSession, sf_dir: str, only: list[str] | None = None) -> Dataset:
    return bind(table(spark, sf_dir, "lineitem"), _specs([b for b in LINE_BITS if only is None or b[0] in only]))


def classed_lines(spark: SparkSession, sf_dir: str) -> Dataset:
    """Ten line bits and the class, feature 10."""
    return bind(table(spark, sf_dir, "lineitem"), [*_specs(LINE_BITS[:10]), FeatureSpec("label", class_label(), 4)])


def classed_rows(spark: SparkSession, sf_dir: str, ds: Dataset) -> DataFrame:
    """code and key of each line, unmerged."""
    code = None
    for f, (_, sql) in zip(ds.features, [*LINE_BITS[:10], ("label", class_label())], strict=True):
        part = F.call_function("shiftleft", F.expr(sql).cast("long"), F.lit(f.shift))
        code = part if code is None else code.bitwiseOR(part)
    return table(spark, sf_dir, "lineitem").select(code.alias("code"), "l_orderkey", "l_linenumber")


def ladder(spark: SparkSession, sf_dir: str) -> Dataset:
    return bind(table(spark, sf_dir, "lineitem"), _specs(ladder_bits()))


def words(spark: SparkSession, sf_dir: str) -> Dataset:
    return bind(table(spark, sf_dir, "documents"), _specs(word_bits()))


def labelled_words(spark: SparkSession, sf_dir: str) -> Dataset:
    """Word bits of labelled documents, with quality as feature 10."""
    both = table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels").select("doc_id", "quality"), "doc_id")
    return bind(both, [*_specs(word_bits()), FeatureSpec("quality", "(quality = 1)")])


def sign(d: int) -> str:
    return f"(element_at(embedding, {d}) > 0)"


def sign_bits(item: str = "element_at(embedding, {})") -> list[tuple[str, str]]:
    """Signs and magnitudes of the 64 components, and the planted parity of two signs."""
    x = [item.format(d) for d in range(1, 65)]
    planted = xor_of(f"({x[2]} > 0)", f"({x[39]} > 0)", "(vec_id % 50 = 0)")
    return [(f"s{d}", f"({c} > 0)") for d, c in enumerate(x, 1)] + [(f"a{d}", f"(abs({c}) > 0.08)") for d, c in enumerate(x, 1)] + [("planted", planted)]


def signs(spark: SparkSession, sf_dir: str, features: int = 129) -> Dataset:
    """Bits of all embeddings over several words; the last of 129 is the planted one."""
    return bind(table(spark, sf_dir, "embeddings"), _specs(sign_bits()[:features]))


def small(spark: SparkSession, sf_dir: str, features: int = 90, rows: int = 33) -> Dataset:
    """The bits of the first rows by vec_id: the small-K shape, for the bench and tests."""
    return bind(table(spark, sf_dir, "embeddings").orderBy("vec_id").limit(rows), _specs(sign_bits()[:features]))


def trait_sql(natural: bool) -> str:
    return "CAST(floor(label / 2) AS INT)" if natural else f"(CASE WHEN vec_id % 25 = 0 THEN 4 ELSE 2 * CAST(({sign(3)} <> {sign(40)}) AS INT) + label % 2 END)"


def regions(spark: SparkSession, sf_dir: str, natural: bool = False, dims: tuple[int, ...] | None = None) -> Dataset:
    """Sign bits of the embedding's two halves and a trait of five levels, last."""
    dims = dims or tuple(range(1, 65))
    specs = [FeatureSpec(f"d{d}", sign(d), group="A" if d <= 32 else "B", position=float(d)) for d in dims]
    return bind(table(spark, sf_dir, "embeddings"), [*specs, FeatureSpec("trait", trait_sql(natural), 5)])


def user_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    bits = [F.max((F.col("event_type") == k).cast("int")).alias(k) for k in KINDS]
    return table(spark, sf_dir, "events").groupBy("user_id", F.date_trunc("day", "ts").alias("day")).agg(*bits, F.max((F.col("value") > 50).cast("int")).alias("big"))


def events(spark: SparkSession, sf_dir: str) -> Dataset:
    return bind(user_days(spark, sf_dir), _specs([(k, f"({k} = 1)") for k in (*KINDS, "big")]))


def star(spark: SparkSession, sf_dir: str) -> Dataset:
    """Bits from six joined tables, and the order priority as a field of five levels, last."""
    t = {n: table(spark, sf_dir, n) for n in ("lineitem", "orders", "customer", "nation", "part", "supplier")}
    j = (
        t["lineitem"].select("l_orderkey", "l_partkey", "l_suppkey")
        .join(t["orders"].select("o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice", "o_orderpriority"), F.col("l_orderkey") == F.col("o_orderkey"))
        .join(t["customer"].select("c_custkey", "c_nationkey", "c_acctbal", "c_mktsegment"), F.col("o_custkey") == F.col("c_custkey"))
        .join(F.broadcast(t["nation"].select("n_nationkey", "n_regionkey")), F.col("c_nationkey") == F.col("n_nationkey"))
        .join(t["part"].select("p_partkey", "p_size", "p_type"), F.col("l_partkey") == F.col("p_partkey"))
        .join(t["supplier"].select("s_suppkey", "s_acctbal"), F.col("l_suppkey") == F.col("s_suppkey"))
    )
    return bind(j, [*_specs(STAR_BITS), FeatureSpec("priority", PRIORITY, 6)])


def json_bits() -> list[tuple[str, str]]:
    return [("k50", json_flag("props", "$.k", ">= 50")), ("big", threshold("value", ">", 50)), ("view", equals("event_type", "view"))]
