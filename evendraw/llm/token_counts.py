"""Token counts by a map-side two-tier lookup.

A pre-token is a run of bytes between ASCII blanks. No merge, composition or split rule
of these tokenizers reaches over a blank, so a text's tokens are the sum over its
pre-tokens. Tier one is a compact table of frequent pre-tokens, whose lengths the
tokenizer gives once on the driver: the vocabulary's whole words, which were chosen for
being frequent, so that no pass over the corpus and no shuffle is needed to find them.
Its size is bounded by the vocabulary's and it is broadcast. Pre-tokens of ASCII find
their entry by their A-Z lower-cased form, as the normaliser lower-cases; others go to
the library as they are, since it composes letters before it lower-cases them. Tier two
is a cache in each Python worker, kept over tasks and bounded, that encodes what tier
one misses. n_frequent counts the pre-tokens that tier one answers.

A text that holds a special token's string in any case of letters, or a control
character or a blank beyond ASCII, is encoded whole by the library.

Cases: null counts as empty and has no tokens; repeated rows, ties and extra
columns need no care; an empty table gives an empty result.
"""

from __future__ import annotations

import json
import re
import sys
import types

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .workspace import ship

LIMIT_TOKENS = 2048
CACHE_ENTRIES = 400_000
LONG_BYTES = 200
#: Added to a length that tier one gives, so that one sum yields tokens and hits.
FREQUENT = 1 << 32
#: Control characters but ASCII blanks, and other blanks, in UTF-8.
ODD = re.compile(rb"[\x00-\x08\x0e-\x1f\x7f]|\xc2[\x80-\xa0]|\xe1\x9a\x80|\xe2\x80[\x80-\x8a\xa8\xa9\xaf]|\xe2\x81\x9f|\xe3\x80\x80")

ship(__name__)


def frequent_lengths(model_json: str) -> dict[bytes, int]:
    """Whole-word vocabulary entries -> number of tokens, as the tokenizer gives it."""
    from tokenizers import Tokenizer

    spec = json.loads(model_json)
    end = spec["model"].get("end_of_word_suffix") or ""
    words = [w[: len(w) - len(end)] for w in spec["model"]["vocab"] if end and w.endswith(end) and len(w) > len(end)]
    words = [w for w in words if w.isascii() and w == w.lower()]
    tok = Tokenizer.from_str(model_json)
    return {w.encode(): len(e.ids) for w, e in zip(words, tok.encode_batch(words, add_special_tokens=False), strict=True)}


def counter(model_json: str, table: dict[bytes, int]):
    """count(text bytes) -> tokens + FREQUENT for each pre-token of tier one, from this
    worker's cache for the model."""
    from tokenizers import Tokenizer

    home = sys.modules.setdefault("_evendraw_worker", types.ModuleType("_evendraw_worker"))
    key = hash(model_json)
    if (known := getattr(home, "counters", {}).get(key)) is not None:
        return known
    tok = Tokenizer.from_str(model_json)
    tok.no_truncation()
    tok.no_padding()
    special = [t["content"].encode().lower() for t in json.loads(model_json).get("added_tokens", [])]

    class Lengths(dict):
        def __missing__(self, unit: bytes) -> int:
            n = table.get(unit.lower()) if unit.isascii() else None
            n = n + FREQUENT if n is not None else len(tok.encode(unit.decode(), add_special_tokens=False).ids)
            if len(unit) <= LONG_BYTES:
                if len(self) >= CACHE_ENTRIES:
                    self.clear()
                self[unit] = n
            return n

    lengths = Lengths()

    def count(text: bytes) -> int:
        if any(s in text.lower() for s in special) or ODD.search(text):
            return len(tok.encode(text.decode(), add_special_tokens=False).ids)
        return sum(map(lengths.__getitem__, text.split()))

    home.counters = {**getattr(home, "counters", {}), key: count}
    return count


def token_counts(docs: DataFrame, tokenizer_path: str, text_col: str = "text", id_col: str = "doc_id", limit_tokens: int = LIMIT_TOKENS) -> DataFrame:
    """One row per row of docs: doc_id, n_bytes, n_tokens, over_limit, n_frequent. The tokenizer
    file is read on the driver and broadcast, a few MB."""
    with open(tokenizer_path, encoding="utf-8") as f:
        model = f.read()
    sent = docs.sparkSession.sparkContext.broadcast((model, frequent_lengths(model)))

    def rows(batches):
        count = counter(*sent.value)
        for batch in batches:
            texts = [t or b"" for t in batch.column("text").cast(pa.binary()).to_pylist()]
            both = np.fromiter(map(count, texts), np.int64, len(texts))
            n, frequent = both % FREQUENT, both // FREQUENT
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(np.fromiter(map(len, texts), np.int64, len(texts))), pa.array(n), pa.array(n > limit_tokens), pa.array(frequent)], ["doc_id", "n_bytes", "n_tokens", "over_limit", "n_frequent"])

    named = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return named.mapInArrow(rows, "doc_id long, n_bytes long, n_tokens long, over_limit boolean, n_frequent long")
