"""Exact token counts of whole texts with overlap resynchronisation for huge ones.

Texts of up to ``whole`` characters go to the tokenizer as they are. A longer text is encoded
in chunks that overlap; each chunk's tokens carry byte offsets. Two neighbouring chunks
are spliced at a token that both of them have, over the same bytes, inside the overlap.

Why this is exact: the tokenizer is a byte-pair encoder whose result is fixed by its adjacent
pairs: a sequence of tokens is the encoding of its text if each two neighbours are the encoding
of their own joint text, and neighbours in any encoding are. In the spliced sequence each two
neighbours stand side by side in the left or in the right chunk's encoding, as the common token
belongs to both. The first token of a chunk can hold the space that the tokenizer puts before
every text, and the last one may be cut, so neither may be the common one, nor may the token
before the common one be a chunk's first. Where no common token is found, the right
chunk begins earlier (the overlap doubles) until it begins where the left chunk does.

Defined results: a null or empty text has 0 bytes and 0 tokens; repeated rows repeat; an empty
table gives no rows.
"""

from __future__ import annotations

from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common
from .common import Texts

MODEL, WHOLE, CHUNK, OVERLAP, LIMIT = "piece_bpe_32k.model", 1 << 16, 1 << 15, 256, 4096


def piece_encoder(model_file: str):
    """(count of tokens for many texts, tokens of one text as (id, begin, end) in its bytes)."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=model_file)

    def spans(text: str) -> list[tuple[int, int, int]]:
        return [(p.id, p.begin, p.end) for p in model.encode(text, return_type="proto").pieces]

    return lambda texts: [len(x) for x in model.encode(texts, num_threads=1)], spans


def spliced_count(text: str, spans: Callable[[str], list[tuple[int, int, int]]], chunk: int = CHUNK, overlap: int = OVERLAP) -> int:
    """Tokens of ``text``, from overlapping chunks of about ``chunk`` bytes; chunks end where a character does."""
    data = text.encode()
    n = len(data)

    def to_character(at: int) -> int:
        while 0 < at < n and data[at] & 0xC0 == 0x80:
            at -= 1
        return at

    def encoded(a: int, b: int) -> list[tuple[int, int, int]]:
        return [(k, x + a, y + a) for k, x, y in spans(data[a:b].decode())]

    begin, end, done = 0, to_character(min(chunk, n)), 0
    left = encoded(begin, end)
    while end < n:
        width, stop = overlap, to_character(min(end + chunk, n))
        while True:
            start = max(begin, to_character(end - width))
            right = encoded(start, stop)
            if start == begin:  # the right chunk holds the left one whole
                at = next((j for j, x in enumerate(right) if j > 1 and x == left[0] and x[1] < x[2]), None) if done else 0
                left = right[at:] if at is not None else encoded(0, stop)
                done, begin = (done, begin) if at is not None else (0, 0)
                break
            if found := splice(left, right):
                done, left, begin = done + found[0], right[found[1] :], start
                break
            width *= 2
        end = stop
    return done + len(left)


def splice(left: list[tuple[int, int, int]], right: list[tuple[int, int, int]]) -> tuple[int, int] | None:
    """Positions in both lists of the last token that both have, away from the ends of either."""
    places = {x: j for j, x in enumerate(right[2:-1], 2) if x[1] < x[2]}
    for i in range(len(left) - 2, 1, -1):
        if left[i][2] <= right[0][1]:
            return None
        j = places.get(left[i])
        if j is not None:
            return i, j
    return None


def token_counts(
    docs: DataFrame,
    model_path: str,
    *,
    id_cols: tuple[str, ...] = ("doc_id",),
    text_col: str = "text",
    whole: int = WHOLE,
    chunk: int = CHUNK,
    overlap: int = OVERLAP,
    limit: int = LIMIT,
) -> DataFrame:
    """id_cols, n_bytes, n_tokens, over_limit, n_chunked (1 if the text was encoded in chunks)."""
    fields = [T.StructField(c, k) for c, k in (("n_bytes", T.LongType()), ("n_tokens", T.LongType()), ("over_limit", T.BooleanType()), ("n_chunked", T.LongType()))]

    def make():
        count, spans = piece_encoder(model_path)

        def function(rows: pa.RecordBatch, texts: Texts) -> dict:
            strings = rows.column(text_col).to_pylist()
            tokens, chunked = [0] * len(strings), [0] * len(strings)
            small = [i for i, s in enumerate(strings) if s and len(s) <= whole]
            for i, n in zip(small, count([strings[i] for i in small]) if small else ()):
                tokens[i] = n
            for i, s in enumerate(strings):
                if s and len(s) > whole:
                    tokens[i], chunked[i] = spliced_count(s, spans, chunk, overlap), 1
            return {"n_bytes": texts.lengths, "n_tokens": pa.array(tokens, pa.int64()), "over_limit": pa.array([n > limit for n in tokens], pa.bool_()), "n_chunked": pa.array(chunked, pa.int64())}

        return function

    return common.by_slice(docs, list(id_cols), text_col, make, fields)


def op4(spark, sf_dir) -> DataFrame:
    from schemagrid import _tokenizer_assets

    return token_counts(common.table(spark, sf_dir, "documents"), _tokenizer_assets.path(MODEL)).select("doc_id", "n_bytes", "n_tokens", "over_limit")
