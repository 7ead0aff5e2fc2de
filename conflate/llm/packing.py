"""Pack tokenised documents into sequences by minimum bin slack."""

from __future__ import annotations

import json
import re
from collections import Counter
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from conflate.llm.text import pack_u32, table
from conflate.plans.materialize import materialize

END_ID = 0
# Code points on which the two tokenizer libraries' letter and blank classes agree (checked in tests/llm).
_PLAIN = re.compile(r"[\t\n\r\x20-\x7e\xa1-ſ‐-‧€]*")


def default_tokenizer() -> str:
    from conflate import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


class Encoder:
    """Ids of a byte-level BPE file, as the ``tokenizers`` library gives them without special tokens.

    Where the file's ids follow its merge order, texts of common code points that hold none of the file's added tokens go through
    ``tiktoken`` on the same vocabulary, which gives the same ids some five times as fast; all others go to the library itself.
    """

    def __init__(self, path: str) -> None:
        from tokenizers import Tokenizer

        self.slow = Tokenizer.from_file(path)
        added = [t.content for t in self.slow.get_added_tokens_decoder().values()]
        self.added = re.compile("|".join(map(re.escape, added))) if added else None
        self.fast = self._ranked(path)

    @staticmethod
    def _ranked(path: str):
        import tiktoken

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model, pre = spec["model"], spec.get("pre_tokenizer") or {}
        plain = model.get("type") == "BPE" and pre.get("type") == "ByteLevel" and pre.get("use_regex", True) and not pre.get("add_prefix_space") and not spec.get("normalizer")
        merges = [m if isinstance(m, str) else " ".join(m) for m in model.get("merges", [])]
        vocab = model["vocab"]
        ranks = [vocab.get(m.replace(" ", "", 1), -1) for m in merges]
        if not plain or not merges or ranks != sorted(set(ranks)) or ranks[0] < 0 or model.get("continuing_subword_prefix") or model.get("end_of_word_suffix"):
            return None
        shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
        back = {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in shown)}
        merged = set(ranks)
        table_ = {bytes(back[c] for c in t): i for t, i in vocab.items() if i in merged or len(t) == 1}
        pattern = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
        return tiktoken.Encoding("ranked", pat_str=pattern, mergeable_ranks=table_, special_tokens={})

    def __call__(self, text: str) -> np.ndarray:
        if self.fast is not None and _PLAIN.fullmatch(text) and not (self.added and self.added.search(text)):
            return np.array(self.fast.encode_ordinary(text), dtype=np.uint32)
        return np.array(self.slow.encode(text, add_special_tokens=False).ids, dtype=np.uint32)


@lru_cache(maxsize=2)
def encoder(path: str) -> Encoder:
    return Encoder(path)


def token_pieces(docs: DataFrame, tokenizer: str | None = None, room: int = 2048, carry: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """``carry`` columns plus ``piece, start, length, ids`` (little-endian unsigned 32-bit) of every text; map-only.

    A text's ids end with id 0; null and empty texts are that id alone. Only texts of more than ``room`` ids
    are cut; the first piece takes the remainder so that all others are full.
    """
    path = tokenizer or default_tokenizer()

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        encode = encoder(path)
        for f in frames:
            for at in range(0, len(f), 500):
                part = f.iloc[at : at + 500]
                rows, cols = [], ([], [], [], [])
                for r, text in enumerate(part["__text"]):
                    ids = np.append(encode(text or "").astype(np.uint32), np.uint32(END_ID))
                    first = len(ids) % room or room
                    cuts = [0, *range(first, len(ids) + 1, room)]
                    for k, (a, b) in enumerate(zip(cuts, cuts[1:], strict=False)):
                        rows.append(r)
                        for c, v in zip(cols, (k, a, b - a, pack_u32(ids[a:b])), strict=True):
                            c.append(v)
                out = part[list(carry)].iloc[rows].reset_index(drop=True)
                for n, c in zip(("piece", "start", "length", "ids"), cols, strict=True):
                    out[n] = c
                yield out

    schema = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in carry)
    return docs.select(*carry, F.col("text").alias("__text")).mapInPandas(run, schema + ", piece int, start long, length long, ids binary")


def fullest(gap: int, counts: dict[int, int]) -> list[int]:
    """Lengths, each at most as often as it is available, whose sum is the largest that fits in ``gap``.

    A bitset holds the reachable sums: bit s is set if some choice sums to s. Lengths are added from the longest,
    in doubling shares of their number, until the gap itself is reachable; walking back
    through the bitsets gives the choice.
    """
    mask = (1 << gap + 1) - 1
    sets, items = [1], []
    for length in sorted((v for v in counts if v <= gap), reverse=True):
        left, share = min(counts[length], gap // length), 1
        while left > 0:
            n = min(share, left)
            sets.append((sets[-1] | sets[-1] << n * length) & mask)
            items.append((length, n))
            left, share = left - n, share * 2
        if sets[-1] >> gap & 1:
            break
    s, out = sets[-1].bit_length() - 1, []
    for k in range(len(items), 0, -1):
        if not sets[k - 1] >> s & 1:
            length, n = items[k - 1]
            out += [length] * n
            s -= length * n
    return out


def minimum_slack_bins(counts: dict[int, int], room: int) -> list[tuple[int, list[int]]]:
    """Bins as ``(times, lengths)``: the longest length left starts a bin and the fullest combination closes it.

    The combination is removed, as often as the numbers left allow, so the work depends on the
    number of different lengths and not on the number of pieces.
    """
    left = Counter({k: v for k, v in counts.items() if v > 0})
    bins = []
    while left:
        top = max(left)
        left[top] -= 1
        lengths = [top, *fullest(room - top, {k: v for k, v in left.items() if v > 0})]
        left[top] += 1
        used = Counter(lengths)
        times = min(left[k] // n for k, n in used.items())
        bins.append((times, lengths))
        for k, n in used.items():
            left[k] -= n * times
            if not left[k]:
                del left[k]
    return bins


def slot_ranges(bins: list[tuple[int, list[int]]]) -> list[tuple[int, int, int, int, int, int]]:
    """For each length, runs of ranks and the places they take: ``length, rank0, n, sequence0, each, offset``.

    Rank r of a length with rank0 <= r < rank0 + n goes to sequence ``sequence0 + r - rank0`` at ``offset``.
    """
    out, sequence, used = [], 0, Counter()
    for times, lengths in bins:
        offset = 0
        for v in lengths:
            out.append((v, used[v], times, sequence, offset))
            used[v] += times
            offset += v
        sequence += times
    return out


def pack(pieces: DataFrame, room: int = 2048, per_group: int = 1_000) -> DataFrame:
    """Place every row of ``pieces(.., length)``: adds ``sequence_id`` and ``offset``.

    The driver sees one count for each length (at most ``room`` rows) and plans bins on the
    counts. A row's rank among those of its length, taken within hashed groups of about ``per_group`` rows
    and added up, picks its place. Lengths must lie in 1..room. ``pieces`` must give the same rows when read again.
    """
    spark = pieces.sparkSession
    counts = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}
    ranges = slot_ranges(minimum_slack_bins(counts, room))
    groups = {v: max(1, -(-n // per_group)) for v, n in counts.items()}
    n_groups = F.broadcast(spark.createDataFrame(list(groups.items()), "length long, groups int"))
    placed = pieces.join(n_groups, "length").withColumn(
        "grp", F.pmod(F.xxhash64(*[c for c in pieces.columns if c != "length"]), "groups").cast("int")
    ).drop("groups")
    sizes = placed.groupBy("length", "grp").agg(F.count("*").alias("n"))
    before = Window.partitionBy("length").orderBy("grp").rowsBetween(Window.unboundedPreceding, -1)
    starts = sizes.select("length", "grp", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("first"))
    inner = Window.partitionBy("length", "grp").orderBy(*[c for c in pieces.columns if c != "length"])
    ranked = placed.withColumn("r", F.row_number().over(inner) - 1).join(starts, ["length", "grp"]).withColumn("rank", F.col("first") + F.col("r"))
    # Which run a rank falls in: a sorted array of each length's run starts, searched per row.
    by: dict[int, list[tuple[int, int, int]]] = {}
    for v, rank0, _, seq, off in ranges:
        by.setdefault(v, []).append((rank0, seq, off))
    runs = spark.createDataFrame([(v, rs) for v, rs in by.items()], "length long, runs array<struct<rank0:long,seq:long,off:long>>")
    at = F.element_at(F.filter("runs", lambda x: x["rank0"] <= F.col("rank")), -1)
    return ranked.join(F.broadcast(runs), "length").withColumn("at", at).select(
        *pieces.columns, (F.col("at.seq") + F.col("rank") - F.col("at.rank0")).alias("sequence_id"), F.col("at.off").alias("offset")
    )


def pack_documents(docs: DataFrame, room: int = 2048, tokenizer: str | None = None) -> DataFrame:
    """Place every document: ``doc_id, piece, start, length, ids_crc32, sequence_id, offset``.

    The texts are tokenised once; what is written and shuffled is each piece's checksum and place, not its
    ids. Rows with a null or repeated id are packed like any other; an empty table packs into nothing.
    """
    pieces = token_pieces(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), tokenizer, room)
    slim = materialize(pieces.select("doc_id", "piece", "start", "length", F.crc32("ids").alias("ids_crc32")), "pieces")
    return pack(slim, room)


def packed_sequences(docs: DataFrame, room: int = 2048, tokenizer: str | None = None) -> DataFrame:
    """The sequences themselves: ``sequence_id, length, ids`` (packed 32-bit) ``, doc_ids``; one shuffle of the ids by sequence."""
    pieces = materialize(token_pieces(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), tokenizer, room).withColumn("uid", F.monotonically_increasing_id()), "pieces")
    places = pack(pieces.select("uid", "length"), room)
    part = F.struct("offset", "doc_id", "ids")
    return (
        pieces.join(places.select("uid", "sequence_id", "offset"), "uid").groupBy("sequence_id")
        .agg(F.sort_array(F.collect_list(part)).alias("parts"), F.sum("length").alias("length"))
        .select("sequence_id", "length", F.expr("aggregate(parts, cast('' as binary), (a, x) -> concat(a, x.ids))").alias("ids"), F.col("parts.doc_id").alias("doc_ids"))
    )


def op2_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(table(spark, sf_dir, "documents"))
