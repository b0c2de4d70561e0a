"""The whole pipeline against its stages in plain Python, the library's tokenizer and SQL."""

import re
import zlib
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pandas as pd
from plain_versions import ascii_lower, exact_components, shingle_set

import corpus_pipeline
from hueweave.llm import mixing, token_orc, toxicity

SF = "/root/testdata/sf0.001"
PLAIN = re.compile(r"[A-Za-z0-9\u0080-\U0010ffff]+")


def not_toxic(spark, docs):
    frame, labels = (spark.read.parquet(f"{SF}/{t}.parquet") for t in ("documents", "labels"))
    scores = {r.doc_id: r.score for r in toxicity.score(spark, frame, toxicity.train(frame, labels)).collect()}
    return docs[[scores[i] < toxicity.THRESHOLD for i in docs.doc_id]]


def without_near_copies(docs):
    sets = {i: shingle_set(t) for i, t in zip(docs.doc_id, docs.text)}
    where, linked = defaultdict(list), []
    for i, s in sets.items():
        for x in s:
            where[x].append(i)
    for i, s in sets.items():
        for j, n in Counter(j for x in s for j in where[x] if j < i).items():
            if 100 * n >= 80 * (len(s) + len(sets[j]) - n):
                linked.append((i, j))
    component = exact_components(sets, linked)
    return docs[[component[i] == i for i in docs.doc_id]]


def without_benchmark(docs):
    words = lambda t: PLAIN.findall(ascii_lower(t))
    shingles = lambda w: Counter(tuple(w[k:k + 5]) for k in range(max(1, len(w) - 4)))
    items = [(w, shingles(w)) for w in map(words, pd.read_parquet(f"{SF}/benchmark.parquet").text) if w]

    def holds(text):
        w = words(text)
        every = set(shingles(w)) if w else set()
        for item, wanted in items:
            if not every.isdisjoint(wanted):
                n = min(len(item), len(w))
                for s in range(len(w) - n + 1):
                    have = shingles(w[s:s + n])
                    shared = sum((have & wanted).values())
                    if shared >= 0.8 * (sum(have.values()) + sum(wanted.values()) - shared):
                        return True
        return False

    return docs[[not holds(t) for t in docs.text]]


def mixed(docs):
    con = duckdb.connect()
    con.register("documents", docs)
    copies = con.execute(mixing.SQL).fetchdf().set_index("doc_id").copies
    return docs.loc[np.repeat(docs.index.values, [int(copies[i]) for i in docs.doc_id])]


def tokens(docs):
    from tokenizers import Tokenizer

    coder, at, rows = Tokenizer.from_file(token_orc.tokenizer_path()), 0, []
    for i, text in docs.sort_values("doc_id", kind="stable")[["doc_id", "text"]].itertuples(index=False):
        ids = [*coder.encode(text or "", add_special_tokens=False).ids, token_orc.END_ID]
        rows.append((i, at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        at += len(ids)
    return rows


def test_pipeline_equals_its_stages_in_plain_python(spark):
    docs = pd.read_parquet(f"{SF}/documents.parquet")
    want = tokens(mixed(without_benchmark(without_near_copies(not_toxic(spark, docs)))))
    got = sorted((r.doc_id, r.start, r.n_tokens, r.ids_crc32) for r in corpus_pipeline.run(spark, SF).collect())
    assert got == sorted(want) and 0 < len(want)
