import random
import zlib

import numpy as np
from metrictree import _tokenizer_assets
import pyarrow as pa
import pytest

from metrictree.llm import piece_viterbi as V
from metrictree.llm import token_codec as T

BPE, PIECES = str(_tokenizer_assets.path("byte_bpe_50k.json")), str(_tokenizer_assets.path("piece_bpe_32k.model"))
ODD = ["Hello  world\n\tfoo ▁bar", "", " ", "  x ", "日本語テキスト🙂 and é", "a" * 300, None, "don't <|endoftext|> stop", "a\n\nb\n c", "x×y÷z ɐ", "1,234.5 ok"]


def texts(n=400):
    rng = random.Random(5)
    parts = ["a", "b", "The", " ", " ", "\n", ".", "'t", "<|endoftext|>", "1", "é", "\t", "  ", "\xa0", "日本", ",!", "…", "▁"]
    return ODD + ["".join(rng.choice(parts) for _ in range(rng.randint(0, 40))) for _ in range(n)]


def test_encoder_equals_the_library():
    from tokenizers import Tokenizer

    whole, enc = Tokenizer.from_file(BPE), T.Encoder(BPE)
    xs = texts()
    ids, at = enc.encode(pa.array(xs))
    for i, x in enumerate(xs):
        assert ids[at[i] : at[i + 1]].tolist() == [*whole.encode(x or "", add_special_tokens=False).ids, 0], x


@pytest.mark.parametrize("limit", [18, 6])
def test_codes_round_trip(limit):
    rng = np.random.default_rng(1)
    ids = np.minimum(rng.geometric(0.2, 5000), 50).astype(np.uint16)
    counts = np.bincount(ids, minlength=60)
    lengths = T.code_lengths(counts, limit)
    used = lengths > 0
    assert (used == (counts > 0)).all() and lengths.max() <= limit and (2.0 ** -lengths[used].astype(float)).sum() <= 1
    bits, at = T.pack(ids, T.canonical(lengths), lengths)
    d = T.Decoder(lengths)
    assert (d.unpack(bits, at, len(ids)) == ids).all()
    assert (d.unpack(bits, at, len(ids), first=T.STRIDE * 3) == ids[T.STRIDE * 3 :]).all()


def test_code_is_as_short_as_huffman():
    import heapq

    counts = np.array([5, 9, 12, 13, 16, 45, 0, 1])
    heap, cost = [int(c) for c in counts if c], 0
    heapq.heapify(heap)
    while len(heap) > 1:
        x = heapq.heappop(heap) + heapq.heappop(heap)
        cost += x
        heapq.heappush(heap, x)
    assert (counts * T.code_lengths(counts)).sum() == cost


def test_corpus_is_written_and_read(spark):
    from tokenizers import Tokenizer

    whole = Tokenizer.from_file(BPE)
    rows = [(7 * i % 101, t) for i, t in enumerate(texts(60))]
    got = T.encode_and_read(spark.createDataFrame([(i, t, 0) for i, t in rows], "doc_id long, text string, counts int"), BPE).orderBy("doc_id").collect()
    start = 0
    for r, (i, t) in zip(got, sorted(rows), strict=True):
        ids = np.array([*whole.encode(t or "", add_special_tokens=False).ids, 0], "<u4")
        assert (r["doc_id"], r["start"], r["n_tokens"], r["ids_crc32"]) == (i, start, len(ids), zlib.crc32(ids.tobytes()))
        start += len(ids)
    assert T.encode_and_read(spark.createDataFrame([], "doc_id long, text string"), BPE).count() == 0


def best(v: V.Vocabulary, text: str) -> list[int]:
    if not text:
        return []
    chars = ["▁", *["▁" if c == " " else "\0" if c == "▁" else c for c in text]]
    own, s = ["▁", *text], "".join(chars)
    score, back = [0.0] + [-np.inf] * len(s), [None] * (len(s) + 1)
    for end in range(1, len(s) + 1):
        for n in range(min(v.longest, end), 0, -1):
            found = v.score.get(s[end - n : end]) or ((None, v.unknown) if n == 1 else None)
            if found and score[end - n] + found[1] > score[end]:
                score[end] = score[end - n] + found[1]
                back[end] = (end - n, [found[0]] if found[0] is not None else v.fallback(own[end - 1]))
    out, p = [], len(s)
    while p:
        out.append(back[p][1])
        p = back[p][0]
    return [i for x in reversed(out) for i in x]


def test_viterbi_finds_the_best_segmentation_and_decodes():
    enc = V.PieceEncoder(PIECES)
    xs = [*texts(200), "supercalifragilistic" * 6, "\x00\x01"]
    ids, at = enc.encode(pa.array(xs))
    data, text_at = enc.decode(ids, at)
    for i, x in enumerate(xs):
        assert ids[at[i] : at[i + 1]].tolist() == best(enc.v, x or ""), x
        assert bytes(data[text_at[i] : text_at[i + 1]]) == (x or "").encode()


def test_stream_commits_inside_a_bounded_window():
    enc = V.PieceEncoder(PIECES)
    for x in [t for t in texts(40) if t] + ["an ordinary sentence of words " * 20]:
        run, window = V.StreamingViterbi(enc.v), 0
        ids = run.feed("▁")
        for c in x:
            ids += run.feed("▁" if c == " " else c, c == "▁")
            window = max(window, run.window)
        assert ids + run.end() == best(enc.v, x)
        assert window <= enc.v.longest + 1


def test_encoding_query(spark):
    df = spark.createDataFrame([(i, t) for i, t in enumerate(ODD)], "doc_id long, text string")
    out = V.encode_documents(df, PIECES).collect()
    assert len(out) == len(ODD) and all(r["round_trip"] for r in out) and all(r["n_ids"] == len(r["ids"]) for r in out)
    assert V.encode_documents(spark.createDataFrame([], "doc_id long, text string"), PIECES).count() == 0
