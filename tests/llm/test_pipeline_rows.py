"""All rows of the pipeline, and of each of its stages, against plain re-implementations."""

import random
import re
import zlib

import duckdb
import numpy as np
import pandas as pd
import pytest
import xxhash

import corpus_pipeline
from gapline.llm import langid, mixing

WORDS = {"en": "the which house of with river and stone were always over".split(), "fr": "la maison avec été toujours rivière où des pierres sous".split()}
KIND = "doc_id bigint, text string, lang string, source string, n_chars bigint, fp string, row string"


def rows():
    rnd = random.Random(8)
    prose = lambda lang, n: " ".join(rnd.choice(WORDS[lang]) + rnd.choice(("", "", ".", ",", "x", str(rnd.randrange(9)))) for _ in range(n))
    items = [(k, prose("en", 20)) for k in range(3)] + [(None, prose("fr", 13))]
    out = []
    for i in range(80):
        lang = rnd.choice(("en", "fr"))
        text = prose(lang, rnd.randint(3, 120))
        if i % 9 == 0:
            text += " " + rnd.choice(items)[1]
        if i % 7 == 3 and i > 20:
            text = out[i - 10][1]
        if i % 11 == 4 and i > 20:
            text = (out[i - 20][1] or "") + " end"
        if i % 13 == 5:
            text = rnd.choice((None, "", "12 34 !", " \n"))
        out.append((i, text, rnd.choice((lang, lang, None)), rnd.choice(("a", "b", "c", None)), 1, "f", "r"))
    return out, items


def fingerprint(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if not words:
        return 0
    shingles = [" ".join(words[k : k + 3]) for k in range(max(1, len(words) - 2))]
    h = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def one_of_each(docs):
    fp = [fingerprint(r[1]) for r in docs]
    label = list(range(len(docs)))
    for _ in docs:
        label = [min(label[j] for j in range(len(docs)) if (fp[i] ^ fp[j]).bit_count() <= 3) for i in range(len(docs))]
    return [min((r for r, x in zip(docs, label) if x == k), key=lambda r: r[0]) for k in sorted(set(label))]


def contaminated(text, items):
    split = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    windows = {tuple(w[k : k + 13]) for _, t in items if (w := split(t)) for k in range(max(1, len(w) - 12))}
    w = split(text)
    hit = {x for n in {len(v) for v in windows} for k in range(len(w) - n + 1) if tuple(w[k : k + n]) in windows for x in range(k, k + n)}
    return bool(hit) and 20 * len(hit) >= len(w)


def mixed(docs):
    con = duckdb.connect()
    con.register("documents", pd.DataFrame([(r[0], r[1], r[3]) for r in docs], columns=["doc_id", "text", "source"]).astype({"doc_id": "int64"}))
    copies = {i: n for i, n in con.execute(f"SELECT doc_id, copies FROM ({mixing.MIX_SQL})").fetchall()}
    return [r for r in docs for _ in range(copies[r[0]])]


def token_rows(docs):
    from gapline import _tokenizer_assets
    from tokenizers import Tokenizer

    tok, start, out = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json")), 0, []
    for r in sorted(docs, key=lambda r: r[0]):
        ids = [*tok.encode(r[1] or "", add_special_tokens=False).ids, 2]
        out.append((r[0], start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    return out


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    path = tmp_path_factory.mktemp("tables")
    docs, items = rows()
    spark.createDataFrame(docs, KIND).repartition(3).write.parquet(str(path / "documents.parquet"))
    spark.createDataFrame(items, "item_id bigint, text string").write.parquet(str(path / "benchmark.parquet"))
    return str(path)


def test_every_stage_and_the_whole(spark, folder):
    docs, items = rows()
    table = spark.read.parquet(f"{folder}/documents.parquet")
    model = langid.fit(table)
    found = dict(zip([r[0] for r in docs], zip(*langid.Scorer(model).predict([r[1] for r in docs]))))
    kept = [r for r in docs if found[r[0]][0] != "und" and found[r[0]][1] >= 0.5]
    assert 0 < len(kept) < len(docs)
    stages = dict(corpus_pipeline.STAGES)
    ids = lambda df: sorted(tuple(r) for r in df.select("doc_id", "text", "lang", "source").collect())
    of = lambda some: sorted(r[:4] for r in some)
    order = lambda xs: sorted(map(str, xs))
    steps = [("language", kept)]
    steps.append(("near_copies", one_of_each(kept)))
    steps.append(("benchmark", [r for r in steps[-1][1] if not contaminated(r[1], items)]))
    steps.append(("mixture", mixed(steps[-1][1])))
    assert len({len(s) for _, s in steps}) == 4
    before = table
    for name, want in steps:
        got = stages[name](spark, before, folder)
        assert got.columns == table.columns and order(r[:4] for r in want) == order(tuple(r)[:4] for r in got.collect()), name
        before = spark.createDataFrame(want, KIND).repartition(2)
    want = token_rows(steps[-1][1])
    run = corpus_pipeline.run(spark, folder)
    assert sorted(tuple(r) for r in run.select("doc_id", "start", "n_tokens", "ids_crc32").collect()) == sorted(want)
    assert ids(before) == of(steps[-1][1])
