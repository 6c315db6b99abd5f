"""Series sets over the given tables: feature columns ``f_<name>`` by (series_id, t), and their layouts."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from catseries.functions.codec import FeatureCodec, FeatureSpec, band
from catseries.session import table


@dataclass(frozen=True)
class SeriesSet:
    """A way to make series of a table."""

    name: str
    codec: FeatureCodec
    features: Callable[[SparkSession, str], DataFrame]

    def frames(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        """series_id, t and words."""
        return self.codec.pack(self.features(spark, sf_dir))


def _specs(*groups: tuple[int, list[str]]) -> FeatureCodec:
    return FeatureCodec(FeatureSpec(n, states) for states, names in groups for n in names)


def _flag(condition: Column) -> Column:
    return F.coalesce(condition, F.lit(False)).cast("int")


# --- usage_grid: events of a user, seen every hour ------------------------------------------------

EVENT_TYPES = ["click", "error", "purchase", "signup", "view"]
GRID_START, GRID_HOURS = "2024-01-01 01:00:00", 720
TOP_CUTS = (8001, 15001)  # of the greatest value within 72 hours, in cents
_PAIRS = list(combinations(EVENT_TYPES, 2))
USAGE_CODEC = _specs(
    (2, [f"seen_{x}_{h}" for x in EVENT_TYPES for h in (6, 24, 72)] + [f"after_{x}_{y}" for x, y in _PAIRS] + [f"near_{x}_{y}" for x, y in _PAIRS] + ["weekend"]),
    (3, ["count_6", "count_24", "count_72", "sum_24", "sum_72", "max_72", "latest", "hour", "count_trend", "value_trend"]),
)


def _usage_numbers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The numbers behind the features, by user and grid hour.

    Events are summed by (user, hour) first; the grid of a user then needs windows over 720 rows, however many events there are.
    """
    start = F.lit(GRID_START).cast("timestamp_ntz")
    micros = F.unix_micros(F.col("ts").cast("timestamp"))
    hour = F.ceil((micros - F.unix_micros(start.cast("timestamp"))) / 3_600_000_000).cast("long") + 1
    events = table(spark, sf_dir, "events").select("user_id", "event_id", "event_type", "value", micros.alias("us"), F.greatest(hour, F.lit(1)).alias("t"))
    in_order = Window.partitionBy("user_id").orderBy("us", "event_id")
    events = events.withColumn("cents", F.round(F.col("value") * 100).cast("long")).withColumn("before", F.lag("cents").over(in_order))
    hourly = events.groupBy("user_id", "t").agg(
        *(F.count(F.when(F.col("event_type") == x, 1)).alias(f"n_{x}") for x in EVENT_TYPES),
        *(F.max(F.when(F.col("event_type") == x, F.col("us"))).alias(f"us_{x}") for x in EVENT_TYPES),
        F.count("*").alias("n"), F.sum("cents").alias("cents"), F.max("cents").alias("top"),
        F.max(F.struct("us", "event_id", "cents", "before")).alias("last"),
    )
    users = events.select("user_id").distinct()
    grid = users.select("user_id", F.explode(F.sequence(F.lit(1).cast("long"), F.lit(GRID_HOURS).cast("long"))).alias("t"))
    rows = grid.join(hourly, ["user_id", "t"], "left")
    by_user = Window.partitionBy("user_id").orderBy("t")
    so_far = by_user.rowsBetween(Window.unboundedPreceding, 0)
    # one running sum for each number; what lies within h hours is its difference to the row h before
    counted = [*(f"n_{x}" for x in EVENT_TYPES), "n", "cents"]
    running = rows.select(
        "user_id", "t", "top",
        *(F.sum(F.coalesce(c, F.lit(0))).over(so_far).alias(f"sum_{c}") for c in counted),
        *(F.max(f"us_{x}").over(so_far).alias(f"us_{x}") for x in EVENT_TYPES),
        *(F.max(F.when(F.col("top") >= cut, F.col("t"))).over(so_far).alias(f"top_{cut}") for cut in TOP_CUTS),
        F.last("last", ignorenulls=True).over(so_far).alias("last"),
    )
    trail = lambda c, h: F.col(f"sum_{c}") - F.coalesce(F.lag(f"sum_{c}", h).over(by_user), F.lit(0))
    return running.select(
        "user_id", "t",
        *(trail(f"n_{x}", h).alias(f"c_{x}_{h}") for x in EVENT_TYPES for h in (6, 24, 72)),
        *(f"us_{x}" for x in EVENT_TYPES),
        *(trail("n", h).alias(f"c_{h}") for h in (6, 24, 48, 72)),
        *(trail("cents", h).alias(f"s_{h}") for h in (24, 72)),
        *(F.coalesce(F.col("t") - F.col(f"top_{cut}") < 72, F.lit(False)).cast("int").alias(f"above_{cut}") for cut in TOP_CUTS),
        "last",
        F.coalesce(F.max("top").over(by_user.rowsBetween(-71, 0)), F.lit(0)).alias("top"),
    )


USAGE_NUMBERS = 30


def usage_raw(spark: SparkSession, sf_dir: str) -> DataFrame:
    """series_id, t and v: USAGE_NUMBERS numbers for each frame of usage_grid, its original motion (hours since an event, at most 720 where there was none)."""
    at = F.unix_micros(F.lit(GRID_START).cast("timestamp")) + (F.col("t") - 1) * 3_600_000_000
    counts = [F.col(f"c_{x}_{h}") for x in EVENT_TYPES for h in (6, 24, 72)] + [F.col(f"c_{h}") for h in (6, 24, 48, 72)]
    since = [F.coalesce((at - F.col(f"us_{x}")) / 3_600_000_000, F.lit(720.0)) for x in EVENT_TYPES]
    money = [F.col(c) / 100 for c in ("s_24", "s_72", "top", "last.cents", "last.before")]
    numbers = [*counts, *since, *money, (F.col("t") % 24)]
    return _usage_numbers(spark, sf_dir).select(F.col("user_id").alias("series_id"), "t", F.array(*(F.coalesce(c.cast("double"), F.lit(0.0)) for c in numbers)).alias("v"))


def usage_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _usage_numbers(spark, sf_dir)
    at = F.timestamp_add("HOUR", F.col("t") - 1, F.lit(GRID_START).cast("timestamp"))
    us = lambda x: F.col(f"us_{x}")
    now, before = F.coalesce(F.col("last.cents"), F.lit(0)), F.col("last.before")
    made = {f"seen_{x}_{h}": _flag(F.col(f"c_{x}_{h}") > 0) for x in EVENT_TYPES for h in (6, 24, 72)}
    made |= {f"after_{x}_{y}": _flag(us(x).isNotNull() & (us(y).isNull() | (us(x) > us(y)))) for x, y in _PAIRS}
    made |= {f"near_{x}_{y}": _flag(F.abs(us(x) - us(y)) <= 12 * 3_600_000_000) for x, y in _PAIRS}
    previous = F.col("c_48") - F.col("c_24")
    made |= {
        "weekend": _flag(F.weekday(at) >= 5),
        "count_6": band(F.col("c_6"), 1, 2), "count_24": band(F.col("c_24"), 2, 4), "count_72": band(F.col("c_72"), 6, 9),
        "sum_24": band(F.col("s_24"), 5001, 15001), "sum_72": band(F.col("s_72"), 20001, 40001),
        "max_72": F.col(f"above_{TOP_CUTS[0]}") + F.col(f"above_{TOP_CUTS[1]}"), "latest": band(now, 2001, 6001),
        "hour": band(F.hour(at), 8, 16),
        "count_trend": F.when(F.col("c_24") < previous, 0).when(F.col("c_24") == previous, 1).otherwise(2),
        "value_trend": F.when(before.isNull() | (now == before), 1).when(now < before, 0).otherwise(2),
    }
    return rows.select(F.col("user_id").alias("series_id"), "t", *(made[n].alias(f"f_{n}") for n in USAGE_CODEC.names))


# --- supply_line: line items of a supplier in shipping order --------------------------------------

PART_TYPES = ["ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD"]
SUPPLY_CODEC = _specs(
    (3, ["flag_a", "flag_r", "flag_n", "open", "quantity", "discount", "tax", "price", "quantity_5", "price_5", "size"]),
    (2, [f"type_{x.lower()}" for x in PART_TYPES]),
    (4, ["quarter"]),
    (2, ["a_over_r", "r_over_n", "a_over_n", "quantity_up", "price_up", "mostly_open"]),
)


def supply_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").select("l_suppkey", "l_partkey", "l_orderkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate")
    parts = table(spark, sf_dir, "part").select("p_partkey", "p_type", "p_size")
    rows = lines.join(parts, lines["l_partkey"] == parts["p_partkey"])
    order = Window.partitionBy("l_suppkey").orderBy("l_shipdate", "l_orderkey", "l_linenumber", "l_partkey")
    total = lambda c, n: F.sum(c).over(order.rowsBetween(1 - n, 0))
    whole = lambda c, k: F.round(F.col(c) * k).cast("long")
    of = lambda c, v: (F.col(c) == v).cast("long")
    rows = rows.select(
        "l_suppkey", F.row_number().over(order).cast("long").alias("t"),
        *(total(of("l_returnflag", x), 15).alias(f"n_{x}") for x in "ARN"),
        total(of("l_linestatus", "O"), 15).alias("n_open"),
        total(whole("l_quantity", 1), 15).alias("q15"), total(whole("l_discount", 100), 15).alias("d15"), total(whole("l_tax", 100), 15).alias("x15"),
        total(whole("l_extendedprice", 100), 15).alias("p15"), total(whole("l_quantity", 1), 5).alias("q5"), total(whole("l_extendedprice", 100), 5).alias("p5"),
        total(F.col("p_size").cast("long"), 15).alias("z15"),
        *(total(of("p_type", x), 15).alias(f"k_{x}") for x in PART_TYPES),
        F.quarter("l_shipdate").alias("quarter"),
    )
    a, r, n, o = (F.col(c) for c in ("n_A", "n_R", "n_N", "n_open"))
    made = {
        "flag_a": band(a, 4, 6), "flag_r": band(r, 4, 6), "flag_n": band(n, 4, 6), "open": band(o, 7, 9),
        "quantity": band(F.col("q15"), 357, 406), "discount": band(F.col("d15"), 70, 81), "tax": band(F.col("x15"), 56, 65),
        "price": band(F.col("p15"), 74_000_000, 85_000_000), "quantity_5": band(F.col("q5"), 113, 143), "price_5": band(F.col("p5"), 23_400_000, 29_600_000),
        "size": band(F.col("z15"), 359, 410), "quarter": F.col("quarter") - 1,
        "a_over_r": _flag(a > r), "r_over_n": _flag(r > n), "a_over_n": _flag(a > n),
        "quantity_up": _flag(3 * F.col("q5") > F.col("q15")), "price_up": _flag(3 * F.col("p5") > F.col("p15")), "mostly_open": _flag(2 * o > 15),
    }
    made |= {f"type_{x.lower()}": _flag(F.col(f"k_{x}") >= 3) for x in PART_TYPES}
    return rows.select(F.col("l_suppkey").alias("series_id"), "t", *(made[n].cast("int").alias(f"f_{n}") for n in SUPPLY_CODEC.names))


# --- vector_tracks: embeddings of one label, ten after ten ----------------------------------------

VECTOR_DIMS = 64
VECTOR_CUTS = (-0.0545, 0.0546)
VECTOR_CODEC = _specs((3, [f"x{i}" for i in range(VECTOR_DIMS)]))


def vector_raw(spark: SparkSession, sf_dir: str) -> DataFrame:
    """series_id, t, class and v, the numbers themselves."""
    rank = F.row_number().over(Window.partitionBy("label").orderBy("vec_id")) - 1
    rows = table(spark, sf_dir, "embeddings").select("vec_id", "label", "embedding", rank.alias("r"))
    return rows.select((F.col("label") * 1000 + F.floor(F.col("r") / 10)).cast("long").alias("series_id"), (F.col("r") % 10 + 1).cast("long").alias("t"), F.col("label").alias("class"), F.col("embedding").alias("v"))


def vector_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    at = lambda i: band(F.col("v")[i].cast("double"), *VECTOR_CUTS)
    return vector_raw(spark, sf_dir).select("series_id", "t", *(at(i).alias(f"f_x{i}") for i in range(VECTOR_DIMS)))


# --- token_stream: words of a text ----------------------------------------------------------------

TOKEN_CODEC = _specs(
    (3, ["length"]),
    (2, ["upper", "caps", "digit", "punct", "ends", "accent", "vowel"]),
    (8, ["first", "last"]),
    (3, ["vowels"]),
    (2, ["at", "slash", "symbol"]),
)
TOKEN = "[^ \\t\\n\\r\\f\\u000B]+"


def _letter_group(c: Column) -> Column:
    """Groups a-c, d-f, g-i, j-l, m-o, p-r, s-z, and everything else."""
    place = F.ascii(c) - 97
    return F.when((place < 0) | (place > 25) | c.isNull() | (c == ""), 7).when(place >= 18, 6).otherwise(F.floor(place / 3)).cast("int")


def token_states(word: Column) -> dict[str, Column]:
    lower = F.lower(word)
    first, last = F.substring(lower, 1, 1), F.substring(lower, -1, 1)
    letters = F.regexp_count(word, F.lit("[A-Za-z]"))
    return {
        "length": band(F.length(word), 4, 8),
        "upper": _flag(word.rlike("^[A-Z]")), "caps": _flag(word.rlike("^[A-Z]{2,}$")), "digit": _flag(word.rlike("[0-9]")),
        "punct": _flag(word.rlike("[.,;:!?]")), "ends": _flag(word.rlike("[.!?]$")), "accent": _flag(word.rlike("[^\\x00-\\x7F]")),
        "vowel": _flag(word.rlike("^[AEIOUaeiou]")), "first": _letter_group(first), "last": _letter_group(last),
        "vowels": band(F.regexp_count(word, F.lit("[AEIOUaeiou]")), 2, 4),
        "at": _flag(F.contains(word, F.lit("@"))), "slash": _flag(F.contains(word, F.lit("/"))), "symbol": _flag(letters == 0),
    }


def tokens_of(texts: DataFrame, key: str) -> DataFrame:
    """(key, text) -> series_id, t, token; whole texts, by built-in functions."""
    return texts.select(F.col(key).cast("long").alias("series_id"), F.posexplode(F.regexp_extract_all(F.coalesce("text", F.lit("")), F.lit(TOKEN), F.lit(0))).alias("at", "token")).select("series_id", (F.col("at") + 1).cast("long").alias("t"), "token")


def token_features(texts: DataFrame, key: str) -> DataFrame:
    made = token_states(F.col("token"))
    return tokens_of(texts, key).select("series_id", "t", *(made[n].alias(f"f_{n}") for n in TOKEN_CODEC.names))


# --- order_book: orders of a customer -------------------------------------------------------------

ORDER_CODEC = _specs((3, ["status"]), (5, ["priority"]), (3, ["price", "price_trend", "gap"]), (4, ["quarter"]), (2, ["weekend", "urgent"]))


def order_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    order = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    rows = table(spark, sf_dir, "orders").select(
        "o_custkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority",
        F.row_number().over(order).cast("long").alias("t"), F.lag("o_totalprice").over(order).alias("price_before"), F.lag("o_orderdate").over(order).alias("date_before"),
    )
    price, days = F.col("o_totalprice"), F.datediff("o_orderdate", "date_before")
    made = {
        "status": F.when(F.col("o_orderstatus") == "F", 0).when(F.col("o_orderstatus") == "O", 1).otherwise(2),
        "priority": F.substring("o_orderpriority", 1, 1).cast("int") - 1,
        "price": band(price, 165000.005, 335000.005),
        "price_trend": F.when(F.col("price_before").isNull() | (price == F.col("price_before")), 1).when(price < F.col("price_before"), 0).otherwise(2),
        "gap": band(F.coalesce(days, F.lit(0)), 60, 240),
        "quarter": F.quarter("o_orderdate") - 1,
        "weekend": _flag(F.weekday("o_orderdate") >= 5),
        "urgent": _flag(F.col("o_orderpriority").startswith("1")),
    }
    return rows.select(F.col("o_custkey").alias("series_id"), "t", *(made[n].cast("int").alias(f"f_{n}") for n in ORDER_CODEC.names))


# --- dialogue: turns of a conversation ------------------------------------------------------------

DIALOGUE_CODEC = _specs((3, ["role", "length"]), (2, ["newline", "digit", "question", "colon", "accent", "longer"]))


def dialogue_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    order = Window.partitionBy("conv_id").orderBy("turn")
    text = F.coalesce("text", F.lit(""))
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", text.alias("text"), F.lag(F.length(text)).over(order).alias("before"))
    made = {
        "role": F.when(F.col("role") == "system", 0).when(F.col("role") == "user", 1).otherwise(2),
        "length": band(F.length("text"), 100, 400),
        "newline": _flag(F.contains("text", F.lit("\n"))), "digit": _flag(F.col("text").rlike("[0-9]")), "question": _flag(F.contains("text", F.lit("?"))),
        "colon": _flag(F.contains("text", F.lit(":"))), "accent": _flag(F.col("text").rlike("[^\\x00-\\x7F]")), "longer": _flag(F.length("text") > F.col("before")),
    }
    return rows.select(F.col("conv_id").alias("series_id"), (F.col("turn") + 1).cast("long").alias("t"), *(made[n].alias(f"f_{n}") for n in DIALOGUE_CODEC.names))


# --- markup_stream: tags of a page ----------------------------------------------------------------

TAG_FAMILIES = {"text": 0, "head": 1, "link": 2, "list": 3, "table": 4, "section": 5, "code": 6}
MARKUP_CODEC = _specs((2, ["closing"]), (8, ["family"]), (2, ["attributes", "href", "script", "list", "heading"]))


def markup_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    tags = F.regexp_extract_all(F.coalesce("html", F.lit("")), F.lit("</?[a-zA-Z][^>]*>"), F.lit(0))
    rows = table(spark, sf_dir, "pages").select(F.col("page_id").alias("series_id"), F.posexplode(tags).alias("at", "tag"))
    name = F.lower(F.regexp_extract("tag", "^</?([a-zA-Z0-9]+)", 1))
    family = F.when(name.isin("p", "b", "i", "em", "span", "br", "strong"), 0).when(name.rlike("^h[1-6]$"), 1).when(name == "a", 2).when(name.isin("ul", "ol", "li"), 3)
    family = family.when(name.isin("table", "tr", "td", "th"), 4).when(name.isin("div", "article", "nav", "footer", "header", "main", "section", "aside"), 5).when(name.isin("script", "style"), 6).otherwise(7)
    made = {
        "closing": _flag(F.col("tag").startswith("</")), "family": family, "attributes": _flag(F.contains("tag", F.lit("="))), "href": _flag(F.contains("tag", F.lit("href="))),
        "script": _flag(name.isin("script", "style")), "list": _flag(name.isin("ul", "ol", "li")), "heading": _flag(name.rlike("^h[1-6]$")),
    }
    return rows.select("series_id", (F.col("at") + 1).cast("long").alias("t"), *(made[n].cast("int").alias(f"f_{n}") for n in MARKUP_CODEC.names))


SETS = {
    s.name: s
    for s in (
        SeriesSet("usage_grid", USAGE_CODEC, usage_features),
        SeriesSet("supply_line", SUPPLY_CODEC, supply_features),
        SeriesSet("vector_tracks", VECTOR_CODEC, vector_features),
        SeriesSet("token_stream", TOKEN_CODEC, lambda spark, sf_dir: token_features(table(spark, sf_dir, "documents"), "doc_id")),
        SeriesSet("order_book", ORDER_CODEC, order_features),
        SeriesSet("dialogue", DIALOGUE_CODEC, dialogue_features),
        SeriesSet("markup_stream", MARKUP_CODEC, markup_features),
    )
}
