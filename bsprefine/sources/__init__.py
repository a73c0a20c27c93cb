"""Tables, edge lists, and edges derived from tables. Every derivation has a partition key: no global order is needed."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import packed as P
from ..store import Store

#: Ids of the right side of a bipartite graph start here.
RIGHT = 1_000_000_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def edge_list(spark: SparkSession, path: str, fmt: str = "text") -> DataFrame:
    """(src, dst, w) from text lines ``src dst [w]``, CSV or JSON; w is 1 where it is missing. Malformed lines go."""
    schema = "src bigint, dst bigint, w bigint"
    if fmt == "json":
        read = spark.read.schema(schema).json(path)
    elif fmt == "csv":
        read = spark.read.schema(schema).csv(path)
    else:
        parts = F.split(F.trim("value"), r"\s+")
        read = spark.read.text(path).select(*[F.get(parts, F.lit(k)).try_cast("bigint").alias(n) for k, n in enumerate(("src", "dst", "w"))])
    return read.where("src is not null and dst is not null").withColumn("w", F.coalesce("w", F.lit(1).cast("bigint")))


def chain_edges(df: DataFrame, key: str, part: Column, order: list, weight: Column | None = None) -> DataFrame:
    """Edges from a row's key to that of the next row of its partition."""
    step = Window.partitionBy(part).orderBy(*order)
    steps = df.select(F.col(key).cast("bigint").alias("src"), F.lead(key).over(step).cast("bigint").alias("dst"), *([weight.over(step).alias("w")] if weight is not None else []))
    return steps.where("dst is not null and src != dst")


def visit_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """User to next user within a day; w: least gap in whole seconds, plus 1."""
    events = table(spark, sf_dir, "events").select("ts", "event_id", "user_id")
    day = Window.partitionBy(F.to_date("ts")).orderBy("ts", "event_id")
    micros = lambda c: F.unix_micros(c.cast("timestamp"))
    steps = events.select(F.col("user_id").alias("src"), F.lead("user_id").over(day).alias("dst"), F.expr("0").alias("z"), ((F.lead(micros(F.col("ts"))).over(day) - micros(F.col("ts"))) / 1000000).alias("gap"))
    return steps.where("dst is not null and src != dst").groupBy("src", "dst").agg((F.min(F.floor("gap")) + 1).cast("bigint").alias("w"))


def trade_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customer to next customer of an order date; w from the ids."""
    orders = table(spark, sf_dir, "orders").select("o_custkey", "o_orderdate", "o_orderkey")
    edges = chain_edges(orders, "o_custkey", F.col("o_orderdate"), ["o_orderkey"]).distinct()
    return edges.withColumn("w", F.expr("1 + pmod(src * 7 + dst * 13, 9)").cast("bigint"))


def pair_edges(df: DataFrame, group: str, item: str) -> DataFrame:
    """Pairs of items (src < dst) of a group; w: rows in common. For groups of bounded size, as an order's lines."""
    x = df.select(F.col(group).alias("k"), F.col(item).alias("src"))
    y = df.select(F.col(group).alias("k"), F.col(item).alias("dst"))
    return x.join(y, "k").where("src < dst").groupBy("src", "dst").agg(F.count("*").alias("w"))


def copurchase_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pair_edges(table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey"), "l_orderkey", "l_partkey")


def letters(text: Column) -> Column:
    """Lower-case words of a to z."""
    return F.filter(F.split(F.lower(text), "[^a-z]+"), lambda w: w != "")


def bigram_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Word to next word of English documents; w: occurrences."""
    docs = table(spark, sf_dir, "documents").where("lang = 'en'").select(letters(F.col("text")).alias("ws"))
    pairs = F.transform(F.sequence(F.lit(0), F.size("ws") - 2), lambda i: F.struct(F.get("ws", i).alias("src"), F.get("ws", i + 1).alias("dst")))
    steps = docs.where("size(ws) > 1").select(F.inline(pairs))
    return steps.where("src != dst").groupBy("src", "dst").agg(F.count("*").alias("w"))


def weighted_edges(df: DataFrame, a: Column, b: Column, w: Column) -> DataFrame:
    """One direction of a bipartite graph: (a, RIGHT + b), summed weight."""
    return df.select(a.cast("bigint").alias("src"), (b + F.lit(RIGHT)).cast("bigint").alias("dst"), w.alias("w")).groupBy("src", "dst").agg(F.sum("w").cast("bigint").alias("w"))


def rating_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_quantity")
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    return weighted_edges(lines.join(orders, "l_orderkey"), F.col("o_custkey"), F.col("l_partkey"), F.col("l_quantity"))


def supply_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey", "l_quantity")
    return weighted_edges(lines, F.col("l_partkey"), F.col("l_suppkey"), F.col("l_quantity"))


def both_ways(edges: DataFrame) -> DataFrame:
    """In one pass over ``edges``, which may be costly to derive."""
    return edges.select(F.inline(F.array(F.struct("src", "dst", "w"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))))


def docword_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Document to word; w: term count. Ids are strings: d followed by the id, or the word."""
    docs = table(spark, sf_dir, "documents").where("lang = 'en'").select("doc_id", F.explode(letters(F.col("text"))).alias("dst"))
    return docs.groupBy(F.concat(F.lit("#"), F.col("doc_id").cast("string")).alias("src"), "dst").agg(F.count("*").alias("w"))


#: Vectors on a side of a cell: a cell is what one call compares.
CELL = 4096
#: Vectors that are multiplied with the other side at once.
TILE = 512
#: Pairs whose cosine is found exactly at once.
PAIRS = 1 << 15
#: Blocks that a bucket of all vectors is cut into at least, so that few vectors are compared by several tasks.
LEAST_BLOCKS = 4


def similar_edges(spark: SparkSession, sf_dir: str, threshold: float = 0.3, packed: bool = False) -> DataFrame:
    """Pairs (src < dst) of vectors with cosine over the threshold, by integer arithmetic; w: floor(cosine * 1e6).

    Compares all pairs, in cells of two blocks of vectors; ``similar_edges_lsh`` compares those that share a bucket.
    ``packed``: many edges in a row, as ``packed`` has them.
    """
    vectors = _complete(spark, sf_dir).withColumn("hashes", F.array(F.lit(0).cast("bigint")))
    return _all_compared(vectors, vectors.count(), threshold, packed)


def _vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = F.transform("embedding", lambda v: F.floor(v.cast("double") * 1048576).cast("bigint"))
    square = F.aggregate(F.transform("x", lambda v: v * v), F.lit(0).cast("bigint"), lambda s, v: s + v)
    return table(spark, sf_dir, "embeddings").select("vec_id", x.alias("x")).withColumn("n", square)


def _complete(spark: SparkSession, sf_dir: str) -> DataFrame:
    """vec_id and embedding; what has no id or lacks a component is near to nothing."""
    return table(spark, sf_dir, "embeddings").where("vec_id is not null and embedding is not null and not exists(embedding, v -> v is null)").select("vec_id", "embedding")


def whole_numbers(vectors: list) -> tuple[np.ndarray, np.ndarray]:
    """floor(v * 1048576) of the components, and the sums of their squares. As doubles where these hold all sums of
    products of two such vectors exactly: then products come from the fast routines, in any order; else as integers."""
    scaled = np.floor(np.stack(vectors).astype(np.float64) * 1048576)
    if not np.isfinite(scaled).all() or np.abs(scaled).max(initial=0) >= 2**62:
        raise ValueError("a vector has a component that is no number of 64 bits")
    squares = (scaled * scaled).sum(1)
    if squares.max(initial=0) < 2**52:
        return scaled, squares
    whole = scaled.astype(np.int64)
    if squares.max(initial=0) >= 2**62:
        raise OverflowError("a sum of squares is beyond 64 bits")
    return whole, (whole * whole).sum(1)


def _near(x: np.ndarray, y: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """Places of rows of x and y, with all whose cosine is over the threshold and few others: by single precision, with
    room for all its rounding."""
    at = np.flatnonzero(x @ y.T > np.float32(threshold - (x.shape[1] + 8) * 2e-7))
    return np.divmod(at, len(y))


def _unit(x: np.ndarray) -> np.ndarray:
    x = x.astype(np.float64)
    size = np.sqrt((x * x).sum(1))[:, None]
    return (x / np.where(size > 0, size, 1)).astype(np.float32)


def _cell(rows: pd.DataFrame, threshold: float):
    """The pairs of a cell as frames: of one block with itself or of two blocks, with the cosine over the threshold. Of
    the buckets that a pair shares, the first gives it; where all vectors met (nth is -1), a pair must share one."""
    nth, low, high = (int(rows[n].iloc[0]) for n in ("nth", "low", "high"))
    rows = rows.assign(length=rows.embedding.map(len))
    for _, like in rows.groupby("length"):
        left, right = like[like.block == low], like[like.block == high]
        if left.empty or right.empty:
            continue
        (x, xn), (y, yn) = whole_numbers(left.embedding.tolist()), whole_numbers(right.embedding.tolist())
        if x.dtype != y.dtype:
            x, y = x.astype(np.int64), y.astype(np.int64)
        xi, yi = left.vec_id.to_numpy(np.int64), right.vec_id.to_numpy(np.int64)
        xh, yh = np.stack(left.hashes.tolist()), np.stack(right.hashes.tolist())
        xn, yn, xu, yu = xn.astype(np.float64), yn.astype(np.float64), _unit(x), _unit(y)
        for i in range(0, len(x), TILE):
            one, two = _near(xu[i : i + TILE], yu, threshold)
            for k in range(0, len(one), PAIRS):
                a, b = one[k : k + PAIRS] + i, two[k : k + PAIRS]
                met = xi[a] < yi[b] if low == high else xi[a] != yi[b]
                if nth:
                    met &= (xh[a] == yh[b]).any(1) if nth < 0 else ~(xh[a, :nth] == yh[b, :nth]).any(1)
                a, b = a[met], b[met]
                with np.errstate(invalid="ignore", divide="ignore"):
                    cos = np.einsum("ij,ij->i", x[a], y[b]).astype(np.float64, copy=False) / np.sqrt(xn[a] * yn[b])
                over = cos > threshold
                p, q = xi[a[over]], yi[b[over]]
                yield pd.DataFrame({"src": np.minimum(p, q), "dst": np.maximum(p, q), "w": np.floor(cos[over] * 1e6).astype(np.int64)})


def _meet(dealt: DataFrame, threshold: float, tasks: int | None = None, packed: bool = False) -> DataFrame:
    """Each two of the ``blocks`` blocks of a bucket meet in a cell; ``tasks``: where cells are so few that their bytes
    would leave them to one task; ``packed``: many edges in a row."""
    cells = dealt.withColumn("other", F.explode(F.expr("sequence(0, blocks - 1)"))).select("vec_id", "embedding", "hashes", "nth", "bucket", "block", F.least("block", "other").alias("low"), F.greatest("block", "other").alias("high"))

    def compare(rows: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        pairs = _cell(pd.concat(list(rows)), threshold)
        return map(P.pack, pairs) if packed else pairs

    key = ["nth", "bucket", "low", "high"]
    return (cells.repartition(tasks, *key) if tasks else cells).groupBy(*key).applyInPandas(compare, P.KIND if packed else "src bigint, dst bigint, w bigint")


_BLOCK = "cast(pmod(xxhash64(vec_id), blocks) as int)"


def _compared(vectors: DataFrame, threshold: float) -> DataFrame:
    """Pairs that share a bucket: equal values at one place of ``hashes``. A bucket is cut into blocks of about CELL
    vectors."""
    placed = vectors.select("*", F.posexplode("hashes").alias("nth", "bucket"))
    sizes = placed.groupBy("nth", "bucket").agg(F.ceil(F.count("*") / CELL).cast("int").alias("blocks"))
    return _meet(placed.join(sizes, ["nth", "bucket"]).withColumn("block", F.expr(_BLOCK)), threshold)


def _all_compared(vectors: DataFrame, count: int, threshold: float, packed: bool = False) -> DataFrame:
    """Of all pairs of ``count`` vectors those that share a value at one place of ``hashes``; each pair is met once."""
    blocks = max(LEAST_BLOCKS, -(-count // CELL))
    dealt = vectors.select("*", F.lit(-1).alias("nth"), F.lit(0).cast("bigint").alias("bucket"), F.lit(blocks).alias("blocks")).withColumn("block", F.expr(_BLOCK))
    return _meet(dealt, threshold, min(blocks * (blocks + 1), 1024), packed)


def similar_edges_lsh(spark: SparkSession, sf_dir: str, threshold: float = 0.3, tables: int = 12, bucket: float = 2.0) -> DataFrame:
    """The same edges by locality-sensitive hashing of unit vectors (approximate: a pair must share a bucket): random
    projections in steps of ``bucket``. At a low threshold near vectors are far apart, so few and wide buckets are
    needed, and each holds a large share of all vectors. Where the buckets then hold more pairs than there are, counted
    as often as they are shared, all pairs meet once and those that share no bucket go: the same edges for less work."""
    vectors = _complete(spark, sf_dir)

    def hashed(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = np.zeros((len(batch), tables), np.int64)
            for width, like in batch.reset_index(drop=True).groupby(batch.embedding.map(len).to_numpy()):
                x = whole_numbers(like.embedding.tolist())[0].astype(np.float64)
                lines = np.random.RandomState(7).normal(size=(tables, width))
                lines /= np.sqrt((lines * lines).sum(1))[:, None]
                size = np.sqrt((x * x).sum(1))
                out[like.index] = np.floor(x @ lines.T / np.where(size > 0, size, 1)[:, None] / bucket)
            yield batch.assign(hashes=list(out))

    vectors = Store(spark, "hashes").keep(vectors.mapInPandas(hashed, "vec_id bigint, embedding array<float>, hashes array<bigint>"), "hashes")
    sizes = vectors.select(F.posexplode("hashes").alias("nth", "bucket")).groupBy("nth", "bucket").agg(F.count("*").alias("n"))
    shared, count = sizes.agg(F.sum(F.col("n").cast("double") * F.col("n")), F.sum(F.when(F.col("nth") == 0, F.col("n")))).head()
    if shared and shared >= float(count) * count:
        return _all_compared(vectors, count, threshold)
    return _compared(vectors, threshold)


def hostpath_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Host of a page to the targets of its links; w: occurrences."""
    pages = table(spark, sf_dir, "pages")
    links = pages.select(F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("src"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]+)"'), F.lit(1))).alias("dst"))
    return links.groupBy("src", "dst").agg(F.count("*").alias("w"))


def chat_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", (F.col("conv_id") * 100 + F.col("turn")).alias("id"))
    return chain_edges(turns, "id", F.col("conv_id"), ["turn"]).withColumn("w", F.lit(1).cast("bigint"))


def place_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customer to nation to region, ids apart by level."""
    up = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("src"), (F.col("c_nationkey") + RIGHT).cast("bigint").alias("dst"))
    top = table(spark, sf_dir, "nation").select((F.col("n_nationkey") + RIGHT).cast("bigint").alias("src"), (F.col("n_regionkey") + 2 * RIGHT).cast("bigint").alias("dst"))
    return up.unionByName(top).withColumn("w", F.lit(1).cast("bigint"))


def literal(spark: SparkSession, edges: list[tuple]) -> DataFrame:
    return spark.createDataFrame([(a, b, *(rest or (1,))) for a, b, *rest in edges], "src bigint, dst bigint, w bigint")
