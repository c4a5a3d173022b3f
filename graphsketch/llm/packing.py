"""Packing token sequences: first-fit decreasing with a tournament tree.

Documents are dealt at random (by a seeded hash) into groups of about
``group_docs`` documents, fewer where texts are long: about ``group_bytes`` of
text.  Inside a group every document is cut at multiples of
the sequence length; the rests go, longest first, each into the first open
sequence that has room, which a tournament tree over the rooms finds in
logarithmic time.  Last, the emptiest sequences are dissolved: their pieces are
cut to fill the rooms of the others, so padding stays small also where no two
rests fit together.
"""

from __future__ import annotations

import json
import os
import re
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsketch.llm.common import slices

SEQUENCE_TOKENS = 2048
GROUP_DOCS = 4096
GROUP_BYTES = 32 << 20
#: A cut never leaves a piece below so many tokens, unless it already was.
LEAST_PIECE = 32
END_ID = 1
#: White space on which regular expression engines differ.
_ODD_SPACE = re.compile(r"[\x1c-\x1f]")

PIECES = "doc_id long, start long, length long, ids binary, doc_tokens long, sequence_id long, offset long"


class FirstFit:
    """Open sequences under a tournament tree: each node holds the larger room below it."""

    def __init__(self, capacity: int):
        self.capacity, self.leaves, self.used = capacity, 1, 0
        self.tree = [0, 0]

    def place(self, size: int) -> int:
        """The first sequence with ``size`` room, a new one if there is none; its room shrinks."""
        tree = self.tree
        if tree[1] < size:
            at = self.used
            self.used += 1
            if at >= self.leaves:
                self._grow()
                tree = self.tree
            node = at + self.leaves
            room = self.capacity - size
        else:
            node = 1
            while node < self.leaves:
                node *= 2
                node += tree[node] < size
            room = tree[node] - size
        tree[node] = room
        slot = node - self.leaves
        while node > 1:
            node //= 2
            best = max(tree[2 * node], tree[2 * node + 1])
            if tree[node] == best:
                break
            tree[node] = best
        return slot

    def _grow(self) -> None:
        level = self.tree[self.leaves :] + [0] * self.leaves
        self.leaves *= 2
        tree = [0] * self.leaves + level
        for node in range(self.leaves - 1, 0, -1):
            tree[node] = max(tree[2 * node], tree[2 * node + 1])
        self.tree = tree


def plan_group(tokens: list[int], capacity: int = SEQUENCE_TOKENS, least_piece: int = LEAST_PIECE) -> list[list[tuple[int, int, int]]]:
    """Sequences as lists of (document, start, length), for documents of the given token counts."""
    whole = [[(d, at, capacity)] for d, n in enumerate(tokens) for at in range(0, n - n % capacity, capacity)]
    rests = sorted(((n % capacity, -d) for d, n in enumerate(tokens) if n % capacity), reverse=True)
    fit, open_ = FirstFit(capacity), []
    for size, d in rests:
        slot = fit.place(size)
        if slot == len(open_):
            open_.append([])
        open_[slot].append((-d, tokens[-d] - size, size))
    return whole + _dissolve(open_, capacity, least_piece)


def _dissolve(open_: list[list[tuple[int, int, int]]], capacity: int, least_piece: int) -> list[list[tuple[int, int, int]]]:
    """Empty the least filled sequences into the rooms of the others, cutting pieces."""
    order = sorted(open_, key=lambda s: sum(p[2] for p in s))
    rooms = [capacity - sum(p[2] for p in s) for s in order]
    total, first = sum(rooms), 0
    while first < len(order) - 1 and total - rooms[first] >= capacity - rooms[first]:
        fill = capacity - rooms[first]
        total -= rooms[first]
        takers = [i for i in range(first + 1, len(order)) if rooms[i] > 0]
        left = list(order[first])
        for i in sorted(takers, key=lambda i: -rooms[i]):
            while left and rooms[i] > 0:
                d, at, size = left.pop()
                take = min(size, rooms[i])
                if take < size and (take < least_piece or size - take < least_piece):
                    take = min(take, size - least_piece)
                    if take < least_piece:
                        left.append((d, at, size))
                        break
                order[i].append((d, at, take))
                rooms[i] -= take
                if take < size:
                    left.append((d, at + take, size - take))
            if not left:
                break
        moved = fill - sum(p[2] for p in left)
        total -= moved
        if left:  # cuts would get too small: what is left keeps its sequence
            order[first] = left
            break
        order[first] = []
        first += 1
    return [s for s in order if s]


def merge_ranks(model: dict) -> dict[bytes, int] | None:
    """Ranks by byte string, if the vocabulary is a byte-level BPE whose ids follow the order of its merges."""
    if model["model"]["type"] != "BPE" or (model.get("pre_tokenizer") or {}).get("type") != "ByteLevel" or model.get("normalizer") or model["pre_tokenizer"]["add_prefix_space"]:
        return None
    # the format writes printable bytes as themselves and the others, in order, from 256 on
    shown = [b for b in range(256) if chr(b).isprintable() and b not in (0x20, 0xA0, 0xAD)]
    letters = {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in shown)}
    added = {t["content"] for t in model["added_tokens"]}
    ranks = {bytes(letters[c] for c in token): i for token, i in model["model"]["vocab"].items() if token not in added}
    merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["model"]["merges"]]
    made = [model["model"]["vocab"][a + b] for a, b in merges]
    return ranks if made == sorted(made) and len(made) + 256 == len(ranks) else None


def encoder(path: str) -> Callable[[list[str]], list[np.ndarray]]:
    """Whole texts to the ids that the vocabulary file gives them, special tokens not added.

    A byte-level vocabulary runs on a faster encoder of the same merges; texts
    that hold an added token's string, or white space on which regular
    expressions differ, and other vocabularies run on the file's own library.
    """
    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    from graphsketch import _tokenizer_assets
    import tiktoken
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(path)
    with open(path, encoding="utf-8") as file:
        model = json.load(file)
    kind = np.dtype("<u2" if tokenizer.get_vocab_size() <= 1 << 16 else "<u4")
    ranks = merge_ranks(model)
    added = [t["content"] for t in model["added_tokens"]]
    fast = tiktoken.Encoding("merges", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={}) if ranks else None

    def one(text: str) -> np.ndarray:
        if fast is None or any(t in text for t in added) or _ODD_SPACE.search(text):
            return np.array(tokenizer.encode(text, add_special_tokens=False).ids, kind)
        return fast.encode_to_numpy(text, disallowed_special=()).astype(kind)

    return lambda texts: [one(t) for t in texts]


def token_counts_dtype(width: int) -> np.dtype:
    return np.dtype("<u2" if width == 2 else "<u4")


def tokenize(docs: DataFrame, vocabulary: str, groups: int, id_col: str = "doc_id", text_col: str = "text", end_id: int = END_ID, seed: int = 0) -> DataFrame:
    """``(doc_id, group_no, width, ids)``: the ids of each text and the end id, packed in ``width`` bytes each."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(vocabulary)
        for batch in slices(batches, 256):
            found = encode(["" if t is None else t for t in batch.column(2).to_pylist()])
            ids = [np.r_[x, np.array([end_id], x.dtype)].tobytes() for x in found]
            width = pa.array([x.dtype.itemsize for x in found], pa.int32())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), width, pa.array(ids, pa.binary())], ["doc_id", "group_no", "width", "ids"])

    text = F.col(text_col).cast("string")
    group = F.pmod(F.xxhash64(F.lit(seed), F.col(id_col), text), F.lit(groups)).cast("int")
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), group.alias("group_no"), text.alias("text")).mapInArrow(kernel, "doc_id long, group_no int, width int, ids binary")


def pack(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text", sequence_tokens: int = SEQUENCE_TOKENS, group_docs: int = GROUP_DOCS, group_bytes: int = GROUP_BYTES, end_id: int = END_ID, seed: int = 0) -> DataFrame:
    """Pieces of packed sequences: ``doc_id, start, length, ids, doc_tokens, sequence_id, offset``.

    ``ids`` holds the piece's ids as little-endian unsigned 32-bit numbers.
    Every id of a document, the end id included, lies in exactly one piece;
    within a sequence offsets run from 0 without gaps.  A null or empty text is
    one end id; rows that repeat and rows without doc_id are packed like all
    others; an empty table gives no rows; further columns are ignored.
    """
    size = docs.agg(F.count("*").alias("docs"), F.coalesce(F.sum(F.octet_length(F.col(text_col).cast("string"))), F.lit(0)).alias("bytes")).first()
    groups = max(1, -(-size["docs"] // group_docs), -(-size["bytes"] // group_bytes))
    tokens = tokenize(docs, vocabulary, groups, id_col, text_col, end_id, seed)

    def fill(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values(["doc_id", "ids"], kind="stable", na_position="last", ignore_index=True)
        ids = [np.frombuffer(x, token_counts_dtype(w)) for x, w in zip(rows["ids"], rows["width"], strict=True)]
        base = int(rows["group_no"].iloc[0]) << 36
        out = []
        for number, pieces in enumerate(plan_group([len(x) for x in ids], sequence_tokens)):
            offset = 0
            for d, start, length in pieces:
                out.append((d, start, length, ids[d][start : start + length].astype("<u4").tobytes(), len(ids[d]), base + number, offset))
                offset += length
        found = pd.DataFrame(out, columns=["doc_id", "start", "length", "ids", "doc_tokens", "sequence_id", "offset"])
        found["doc_id"] = rows["doc_id"].astype("Int64").to_numpy()[found["doc_id"].to_numpy(int)] if len(found) else found["doc_id"]
        return found

    return tokens.groupBy("group_no").applyInPandas(fill, PIECES)


def padding(pieces: DataFrame, sequence_tokens: int = SEQUENCE_TOKENS) -> DataFrame:
    """One row: sequences, tokens, padding and its share; a sequence whose length is a power of two is not padded."""
    used = pieces.groupBy("sequence_id").agg(F.sum("length").alias("used"))
    whole = F.col("used").bitwiseAND(F.col("used") - 1) == 0
    pad = F.when(whole, F.lit(0)).otherwise(F.lit(sequence_tokens) - F.col("used"))
    return used.agg(F.count("*").alias("sequences"), F.sum("used").alias("tokens"), F.sum(pad).alias("padding"), (F.sum(pad) / F.sum(F.col("used") + pad)).alias("share"))
