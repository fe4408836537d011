"""Language identification by compression: a zstandard raw-content dictionary for each language, the smallest size wins.

The dictionaries are cut from at most ``SAMPLE_DOCS`` labelled texts of each language, ``DICT_BYTES`` in all (the bound of
the training sample; texts are taken in the order of a hash of their id, each as ``SLICES`` equally long slices spread over
the whole of it). A text is compressed with each dictionary in
pieces of ``PIECE`` bytes, so that all of a long text is judged by the dictionary rather than by its own beginning; the
sizes of the pieces add up. Case is folded in both. The score is the margin between the two smallest sums, as a share of the larger, scaled to
0..1 by ``FULL_MARGIN``; below ``NARROW`` the prediction is flagged as rejected.

Null texts and texts without a letter: ``und``, score 0, rejected. Ties go to the language that sorts first. With one
language learned, it wins with score 1; with none, everything is ``und``. Repeated rows get equal results. Only doc_id and
text are read when predicting.
"""

from __future__ import annotations

import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from veil.llm.common import first_of_each

SAMPLE_DOCS = 200
DICT_BYTES = 32 << 10
PIECE = 512
SLICES = 8
LEVEL = 5
FULL_MARGIN = 0.25
NARROW = 0.02
UNKNOWN = "und"


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def folded(text: str) -> bytes:
    return text.lower().encode("utf-8", "surrogatepass")


def sliced(raw: bytes, n: int) -> bytes:
    """n bytes at most, from all over a text."""
    if len(raw) <= n:
        return raw
    step = max(1, n // SLICES)
    return b"".join(raw[at : at + step] for k in range(SLICES) for at in ((len(raw) - step) * k // (SLICES - 1),))[:n]


def learn(labelled: DataFrame) -> dict[str, bytes]:
    """Dictionaries by language, from (doc_id, text, lang) rows. The texts that come to the driver are bounded by SAMPLE_DOCS."""
    ids = first_of_each(labelled.select("doc_id", "lang"), "lang", SAMPLE_DOCS)
    size, room = F.length("text"), DICT_BYTES // SLICES
    slices = [F.substring("text", (F.lit(1) + F.floor((size - room) * k / (SLICES - 1))).cast("int"), F.lit(room)) for k in range(SLICES)]
    few = labelled.select("doc_id", "lang", F.when(size <= DICT_BYTES, F.col("text")).otherwise(F.concat(*slices)).alias("text"))
    few = few.join(F.broadcast(ids.select("doc_id", "lang").distinct()), ["doc_id", "lang"]).dropDuplicates(["doc_id", "lang"])
    by_lang: dict[str, list[bytes]] = {}
    for r in few.orderBy("lang", F.xxhash64("doc_id"), "doc_id").toLocalIterator():
        by_lang.setdefault(r.lang, []).append(folded(r.text or ""))
    out = {}
    for lang, texts in by_lang.items():
        share = max(256, DICT_BYTES // max(1, len(texts)))
        pieces = [sliced(t, share) for t in texts]
        room = DICT_BYTES - sum(map(len, pieces))
        for k, t in enumerate(texts):  # long texts fill what short ones leave
            if room > 0 and len(t) > share:
                more = sliced(t, share + room)
                room -= len(more) - len(pieces[k])
                pieces[k] = more
        out[lang] = b"\n".join(pieces)[:DICT_BYTES]
    return {k: v for k, v in out.items() if v}


def classifier(dictionaries: dict[str, bytes]):
    """For mapInArrow over (doc_id, held_out, text, letters)."""
    langs = sorted(dictionaries)

    def run(batches):
        packs = []
        for lang in langs:
            d = zstandard.ZstdCompressionDict(dictionaries[lang], dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            d.precompute_compress(level=LEVEL)
            packs.append(zstandard.ZstdCompressor(level=LEVEL, dict_data=d, write_content_size=False, write_checksum=False, write_dict_id=False).compress)
        for batch in batches:
            best, score, narrow = [], [], []
            for text, letters in zip(batch.column("text").to_pylist(), batch.column("letters").to_pylist(), strict=True):
                if not letters or not langs:
                    best.append(UNKNOWN), score.append(0.0), narrow.append(True)
                    continue
                raw = folded(text)
                pieces = [raw[i : i + PIECE] for i in range(0, len(raw), PIECE)]
                sizes = [sum(map(len, map(pack, pieces))) for pack in packs]
                order = sorted(range(len(langs)), key=lambda k: (sizes[k], k))
                margin = 1 - sizes[order[0]] / sizes[order[1]] if len(langs) > 1 else 1.0
                best.append(langs[order[0]])
                score.append(min(1.0, margin / FULL_MARGIN))
                narrow.append(margin < NARROW)
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), batch.column("held_out"), pa.array(best, pa.string()), pa.array(score, pa.float64()), pa.array(narrow, pa.bool_())],
                ["doc_id", "held_out", "lang_pred", "score", "rejected"],
            )

    return run


def predict(docs: DataFrame, dictionaries: dict[str, bytes]) -> DataFrame:
    """doc_id, held_out, lang_pred, score, rejected, a row for each document."""
    kind = dict(docs.dtypes)["doc_id"]
    d = docs.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "text", F.coalesce(F.col("text").rlike(r"\p{L}"), F.lit(False)).alias("letters"))
    return d.mapInArrow(classifier(dictionaries), f"doc_id {kind}, held_out boolean, lang_pred string, score double, rejected boolean")


def language_query(docs: DataFrame) -> DataFrame:
    return predict(docs, learn(docs.where(~held_out(F.col("doc_id"))).select("doc_id", "text", "lang")))
