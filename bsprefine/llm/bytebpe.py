"""Byte-level BPE with the tiktoken library and a local rank file, and token counts attributed to sections.

Texts longer than ``safe`` characters are split before encoding, only between a character that isn't white space and
one that is, where the pre-tokenizer's matches always end; the ids are the same as those of the whole text. Decoding
joins the raw bytes of the tokens.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from .codes import byte_codes, safe_parts
from .common import pick, task

SAFE = 1 << 16


def encode(codes, text: str, safe: int = SAFE) -> list[int]:
    if len(text) <= safe:
        return codes.encode_ordinary(text)
    out: list[int] = []
    for part in safe_parts(text, safe):
        out += codes.encode_ordinary(part)
    return out


def round_trip(docs: DataFrame, ranks: str, pattern: str, with_ids: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 (and the ids) of each row.

    A null text counts as empty: no ids, and the digests of nothing. Rows are independent; ids may repeat or be null.
    """

    def run(batches):
        codes = byte_codes(ranks, pattern)
        for batch in batches:
            out = []
            for doc_id, text in zip(batch.doc_id.array, batch.text):
                ids = encode(codes, text)
                out.append((doc_id, len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(codes.decode_bytes(ids)).hexdigest()) + ((ids,) if with_ids else ()))
            yield pd.DataFrame(out, columns=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"] + ["ids"] * with_ids).astype({"doc_id": "Int64"})

    return pick(docs, id_col, text_col).mapInPandas(task("bytes", run), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<long>" * with_ids)


RULES = ("start", "end", "most")


def share_out(edges: np.ndarray, starts: np.ndarray, ends: np.ndarray, rule: str) -> np.ndarray:
    """The section of each token span. ``edges``: where sections begin, then where the last ends.

    start: the section of the span's first byte; end: of its last; most: the one that holds most of it, the earlier one
    of several that hold as much.
    """
    first = np.searchsorted(edges, starts, "right") - 1
    last = np.searchsorted(edges, ends - 1, "right") - 1
    if rule == "start":
        return first
    if rule == "end":
        return last
    own = first.copy()
    for k in np.nonzero(first != last)[0]:
        cuts = np.clip(edges[first[k] : last[k] + 2], starts[k], ends[k])
        own[k] = first[k] + int(np.argmax(np.diff(cuts)))
    return own


def count_by_section(docs: DataFrame, ranks: str, pattern: str, rule: str = "start", separator: str = "\n", id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each section (a line with its separator): doc_id, section, start_char, end_char, n_tokens, n_crossing.

    Each document is encoded once, whole. A byte-level token's span follows from the lengths of the tokens before it;
    spans are joined to sections by position, and a token that crosses a boundary is allocated by ``rule``. n_tokens of
    a document's sections add up to the document's tokens; n_crossing counts those of them that cross a boundary. A
    null or empty text is one empty section without tokens.
    """
    if rule not in RULES:
        raise ValueError(f"rule is one of {RULES}")

    def run(batches):
        codes = byte_codes(ranks, pattern)
        sizes = _sizes(codes)
        for batch in batches:
            out = []
            for doc_id, text in zip(batch.doc_id.array, batch.text):
                lines = _sections(text, separator)
                chars = np.cumsum([0, *map(len, lines)])
                bounds = np.cumsum([0, *(len(x) if x.isascii() else len(x.encode("utf-8", "surrogatepass")) for x in lines)])
                ends = np.cumsum(sizes[np.array(encode(codes, text), np.int64)])
                starts = np.concatenate(([0], ends[:-1])) if len(ends) else ends
                own = share_out(bounds, starts, ends, rule)
                tokens = np.bincount(own, minlength=len(lines))
                across = np.searchsorted(bounds, starts, "right") != np.searchsorted(bounds, ends - 1, "right") if len(ends) else np.zeros(0, bool)
                crossing = np.bincount(own[across], minlength=len(lines))
                out += [(doc_id, k, int(chars[k]), int(chars[k + 1]), int(tokens[k]), int(crossing[k])) for k in range(len(lines))]
            yield pd.DataFrame(out, columns=["doc_id", "section", "start_char", "end_char", "n_tokens", "n_crossing"]).astype({"doc_id": "Int64"})

    return pick(docs, id_col, text_col).mapInPandas(task("bytes", run), "doc_id long, section long, start_char long, end_char long, n_tokens long, n_crossing long")


def _sections(text: str, separator: str) -> list[str]:
    parts = text.split(separator)
    return [x + separator for x in parts[:-1]] + ([parts[-1]] if parts[-1] or len(parts) == 1 else [])


def _sizes(codes) -> np.ndarray:
    out = np.zeros(codes.n_vocab, np.int64)
    for token in codes.token_byte_values():
        out[codes.encode_single_token(token)] = len(token)
    return out
