"""Document fingerprints from chains of content words behind common words, compared by Jaccard similarity."""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridjoin.llm.common import keyed_texts
from gridjoin.mining.components import connect
from gridjoin.runtime import settle

# Common words of English, French, German and Spanish, the anchors of signatures.
COMMON = frozenset(
    "a an and are as at be by for from has he in is it its of on or that the this to was were will with "
    "de des du elle en est et il la le les dans par pas pour que qui sur un une au aux avec ce "
    "der die das den dem ein eine und ist im mit nicht sich von zu auf für als auch es "
    "el los las del y con no se su una por lo al como más".split()
)
CHAIN, SPACING = 2, 1
_WORD = re.compile(r"[^\W_]+")


def signatures(text: str, chain: int = CHAIN, spacing: int = SPACING) -> frozenset[int]:
    """64-bit hashes of the signatures of a text: a common word with the next `chain` content words, every
    `spacing`-th one. Common words that have fewer behind them give none. A text without signatures
    is its own: the hash of its words, or of itself if it has none."""
    words = _WORD.findall(text.lower())
    content: list[str] = []
    anchors: list[tuple[str, int]] = []
    for w in words:
        if w in COMMON:
            anchors.append((w, len(content)))
        else:
            content.append(w)
    last = len(content) - (chain - 1) * spacing
    found = frozenset(xxhash.xxh3_64_intdigest(f"{w} {' '.join(content[k : k + chain * spacing : spacing])}") for w, k in anchors if k < last)
    return found or frozenset((xxhash.xxh3_64_intdigest("\x01" + " ".join(words) if words else "\x02" + text),))


def fingerprint(found: frozenset[int]) -> str:
    """A set of signatures as text: how many, and a 128-bit digest of them in order."""
    return f"{len(found)}-{hashlib.blake2b(np.sort(np.fromiter(found, np.uint64, len(found))).tobytes(), digest_size=16).hexdigest()}"


def likeness(a: frozenset[int], b: frozenset[int], least: float = 0.0) -> float:
    """Jaccard similarity; 0 without looking at the sets where their sizes alone keep it below `least`."""
    small, large = sorted((len(a), len(b)))
    if small < least * large:
        return 0.0
    both = len(a & b)
    return both / (small + large - both)


def signature_sets(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", chain: int = CHAIN, spacing: int = SPACING) -> DataFrame:
    """(doc_id, fingerprint, signatures array<bigint>) of every whole text; null texts are empty."""

    def work(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            sets = [signatures(t, chain, spacing) for t in batch.column("text").to_pylist()]
            arrays = [np.sort(np.fromiter(s, np.uint64, len(s)).view(np.int64)) for s in sets]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(map(fingerprint, sets), pa.string()), pa.array(arrays, pa.list_(pa.int64()))], ["doc_id", "fingerprint", "signatures"])

    docs = keyed_texts(df, id_col, text_col)
    return docs.mapInArrow(work, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, fingerprint string, signatures array<bigint>")


def _band_edges(p: int, q: int) -> list[int]:
    """Least sizes of the partitions by set length: sets whose sizes are within p / q of each other are in one or in two neighbouring ones."""
    edges = [1]
    while edges[-1] < 1 << 31 and p < q:
        edges.append(edges[-1] * q // p + 1)
    return edges


def similar_sets(sets: DataFrame, threshold: float = 0.8) -> DataFrame:
    """(fingerprint_a, fingerprint_b, similarity) of different sets whose Jaccard similarity reaches the threshold.

    Equal sets are one. Each set of length n announces its n - ceil(threshold * n) + 1 rarest signatures, in the partitions of
    set length that can hold a partner (lengths within a factor of the threshold); sets that share one are
    candidates, pruned by length before their signatures are compared. Thresholds are taken as the decimal fractions that they are
    written as, so that pairs exactly at one are found. Result and candidates grow with the pairs of a group of different, similar sets.
    """
    share = Fraction(str(threshold))
    p, q = share.numerator, share.denominator
    if not 0 < p <= q:
        raise ValueError("a threshold above 0 and at most 1")
    distinct = settle(sets.dropDuplicates(["fingerprint"]).select("fingerprint", "signatures"), "sets")
    tokens = distinct.select("fingerprint", F.size("signatures").alias("n"), F.explode("signatures").alias("s"))
    rarity = tokens.groupBy("s").agg(F.count("*").alias("df"))
    ranked = tokens.join(rarity, "s").groupBy("fingerprint", "n").agg(F.sort_array(F.collect_list(F.struct("df", "s"))).alias("x"))
    band = F.size(F.filter(F.lit(_band_edges(p, q)).cast("array<bigint>"), lambda edge: edge <= F.col("n")))
    told = ranked.select("fingerprint", "n", band.alias("band"), F.explode(F.expr(f"slice(x, 1, int(n - (n * {p}L + {q - 1}) div {q} + 1))")).alias("t")).select("fingerprint", "n", "band", F.col("t.s").alias("s"))
    other = told.select(F.col("fingerprint").alias("fingerprint_b"), F.col("n").alias("m"), F.explode(F.array("band", F.col("band") + 1)).alias("band"), "s")
    pairs = told.join(other, ["band", "s"]).where((F.col("m") <= F.col("n")) & (F.col("m") * q >= F.col("n").cast("bigint") * p) & (F.col("fingerprint") != F.col("fingerprint_b")))
    pairs = pairs.select(F.least("fingerprint", "fingerprint_b").alias("fingerprint_a"), F.greatest("fingerprint", "fingerprint_b").alias("fingerprint_b")).distinct()
    left = distinct.select(F.col("fingerprint").alias("fingerprint_a"), F.col("signatures").alias("a"))
    right = distinct.select(F.col("fingerprint").alias("fingerprint_b"), F.col("signatures").alias("b"))
    both = F.size(F.array_intersect("a", "b"))
    done = pairs.join(left, "fingerprint_a").join(right, "fingerprint_b").select("fingerprint_a", "fingerprint_b", both.cast("bigint").alias("both"), (F.size("a") + F.size("b") - both).alias("union"))
    return done.where(F.col("both") * q >= F.col("union") * p).select("fingerprint_a", "fingerprint_b", (F.col("both") / F.col("union")).alias("similarity"))


def near_groups(df: DataFrame, threshold: float = 0.8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fingerprint, component_id): documents grouped by chains of similar sets; component_id is the least id of the group."""
    sets = settle(signature_sets(df, id_col, text_col), "spots")
    own = settle(sets.groupBy("fingerprint").agg(F.min("doc_id").alias("id")), "own")
    links = similar_sets(sets, threshold)
    a, b = own.select(F.col("fingerprint").alias("fingerprint_a"), F.col("id").alias("id_a")), own.select(F.col("fingerprint").alias("fingerprint_b"), F.col("id").alias("id_b"))
    joined = connect(links.join(a, "fingerprint_a").join(b, "fingerprint_b"))
    groups = own.join(joined, "id", "left").select("fingerprint", F.coalesce("component", "id").alias("component_id"))
    return sets.select("doc_id", "fingerprint").join(groups, "fingerprint").select("doc_id", "fingerprint", "component_id")


def against_edits(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", parts: int | None = None) -> DataFrame:
    """For each row: doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next.

    The next row is the one before in ascending order of ids (equal ids by a hash of the text, null ids first), and the last
    one for the first. Texts are dealt once, by ranges of ids whose bounds come from quantiles; the last row of each
    range is sent to the range above as well, so that no task needs another's rows. A null text is empty; an
    empty table gives an empty result.
    """
    spark = df.sparkSession
    rows = keyed_texts(df, id_col, text_col).withColumn("doc_id", F.col("doc_id").cast("bigint")).withColumn("h", F.xxhash64("text"))
    parts = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))
    cuts = sorted({int(x) for x in rows.approxQuantile("doc_id", [i / parts for i in range(1, parts)], 0.2 / parts)}) if parts > 1 else []
    bucket = F.size(F.filter(F.lit(cuts).cast("array<bigint>"), lambda c: c <= F.coalesce("doc_id", F.lit(-(1 << 63)).cast("bigint")))) if cuts else F.lit(0)
    rows = rows.withColumn("bucket", bucket.cast("int"))
    tops = sorted((r.bucket, r.top) for r in rows.groupBy("bucket").agg(F.max(F.struct("doc_id", "h")).alias("top")).collect())
    ends = [(above[0], *top) for (_, top), above in zip(tops, tops[1:] + tops[:1])]
    sent = spark.createDataFrame(ends, "to int, e bigint, g bigint")
    carried = rows.join(F.broadcast(sent), (F.col("g") == F.col("h")) & F.col("e").eqNullSafe(F.col("doc_id"))).select("doc_id", "text", "h", F.col("to").alias("bucket"), F.lit(True).alias("carried"))
    dealt = rows.withColumn("carried", F.lit(False)).unionByName(carried)
    dealt = dealt.repartition(max(1, len(tops)), "bucket").sortWithinPartitions("bucket", "carried", F.desc_nulls_last("doc_id"), F.desc("h"))

    def work(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for batch in it:
            out: list[tuple] = []
            for key, text, place, carried in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "text", "bucket", "carried"))):
                now = (key, text, place, carried, signatures(text))
                if held and held[2] == place and not held[3]:
                    mine, n = held[4], len(held[1])
                    m = n // 3
                    edited = held[1][: n - m] + text[:m]
                    other = signatures(edited) if m else mine
                    out.append((held[0], n, hashlib.sha256(edited.encode()).hexdigest(), fingerprint(mine), fingerprint(other), likeness(mine, other), likeness(mine, now[4])))
                held = now
            columns = list(zip(*out)) or [()] * 7
            kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds)], ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"])

    return dealt.mapInArrow(work, "doc_id bigint, n_chars bigint, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")
