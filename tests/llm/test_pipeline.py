"""The pipeline against a plain Python version of its stages, and on odd rows."""

import hashlib

import numpy as np
import pytest


corpus_pipeline = pytest.importorskip("corpus_pipeline")

SF = "/root/testdata/sf0.001"


def folded_words(text: str) -> list[str]:
    """Lower case, ASCII punctuation as white space."""
    marks = "".join(chr(c) for c in range(33, 127) if not chr(c).isalnum())
    return [w for w in "".join(" " if c in marks else c for c in (text or "").lower()).translate(dict.fromkeys(range(9, 14), " ")).split(" ") if w]


def alignment(item: np.ndarray, doc: np.ndarray) -> int:
    """Smith-Waterman over the whole document, diagonal by diagonal."""
    n, m = len(item), len(doc)
    before, last, best = np.zeros(n + 1, int), np.zeros(n + 1, int), 0
    for k in range(2, n + m + 1):  # cells (i, k - i)
        now = np.zeros(n + 1, int)
        i = np.arange(max(1, k - m), min(n, k - 1) + 1)
        now[i] = np.maximum.reduce([np.zeros(len(i), int), before[i - 1] + np.where(item[i - 1] == doc[k - i - 1], 2, -1), last[i - 1] - 1, last[i] - 1])
        best, before, last = max(best, int(now.max())), last, now
    return best


def test_pipeline_matches_brute_force(spark):
    """Each stage by itself in plain Python but for the surrogates, which have their own tests: languages by letters, components, alignment of every document with every item it shares a word triple with, ids by the library."""
    import tokenizers
    from test_llm_operators import documents, texts_of

    from ridsets.llm.bpe_stream import default_definition
    from ridsets.llm.pii_surrogates import replace_entities

    rows = {d: t for d, t in texts_of(documents(spark)) if t and any(c.isalpha() for c in t)}
    rows = _representatives(rows)
    items = [folded_words(r["text"]) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    number: dict[str, int] = {}
    coded = lambda words: np.array([number.setdefault(w, len(number)) for w in words], int)
    triples = [set(zip(w, w[1:], w[2:], strict=False)) for w in items]
    bad = set()
    for d, t in rows.items():
        words = folded_words(t)
        own = set(zip(words, words[1:], words[2:], strict=False))
        if any(own & x and alignment(coded(item), coded(words)) >= len(item) for item, x in zip(items, triples, strict=True)):
            bad.add(d)
    kept = spark.createDataFrame([(d, t) for d, t in rows.items() if d not in bad], "doc_id long, text string")
    library = tokenizers.Tokenizer.from_str(default_definition())
    want = {}
    for r in replace_entities(kept, "doc_id", "text", count_col=None).collect():
        ids = library.encode(r["text"], add_special_tokens=False).ids
        shown = library.decode(ids, skip_special_tokens=False)
        want[r["doc_id"]] = (len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(shown.encode()).hexdigest())
    got = {r["doc_id"]: (r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) for r in corpus_pipeline.run(spark, SF).collect()}
    assert bad and got == want


def _representatives(rows: dict) -> dict:
    from test_llm_operators import brute_components

    found = brute_components(rows.items())
    return {d: t for d, t in rows.items() if found[d][1] == d}


def test_stages_keep_columns(spark, odd, none):
    for df in (odd, none):
        docs = df
        for _, stage in corpus_pipeline.STAGES[:-1]:
            docs = stage(spark, docs, SF)
            assert docs.columns == df.columns and docs.schema.simpleString() == df.schema.simpleString()
        out = corpus_pipeline.STAGES[-1][1](spark, docs, SF)
        assert out.count() == docs.count()
