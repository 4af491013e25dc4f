import string

import pytest

import corpus_pipeline
from meshagg.llm import toxicity
from meshagg.llm.shared import scratch_path, table

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def stages(spark):
    docs, out = table(spark, SF, "documents"), []
    for name, stage in corpus_pipeline.STAGES:
        path = scratch_path(spark, name)
        stage(spark, docs, SF).write.parquet(path)
        after = spark.read.parquet(path)
        out.append((name, docs, after))
        docs = after
    return {name: (before, after) for name, before, after in out}


def grams(text, k=5):
    w = (text or "").encode().lower().split()
    return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else {tuple(w)} if w else set()


def test_columns_and_kept_rows(stages):
    for name, (before, after) in stages.items():
        if name != "token_output":
            assert after.columns == before.columns
    assert {r.doc_id for r in stages["toxicity"][1].collect()} < {r.doc_id for r in stages["toxicity"][0].collect()}


def test_near_duplicates_go(stages):
    before, after = ({r.doc_id: grams(r.text) for r in x.collect()} for x in stages["near_dedup"])
    root = {d: d for d in before}
    for a in before:
        for b in before:
            if a < b and before[a] and before[b] and 100 * len(before[a] & before[b]) >= 80 * len(before[a] | before[b]):
                x, y = root[a], root[b]
                root = {d: min(x, y) if r in (x, y) else r for d, r in root.items()}
    assert set(after) == {d for d, r in root.items() if d == r}


def test_mix_takes_no_document_more_than_three_times(stages):
    size = {r.doc_id: len(r.text.encode().split()) for r in stages["mixing"][0].collect()}
    taken = {}
    for r in stages["mixing"][1].collect():
        taken[r.doc_id] = taken.get(r.doc_id, 0) + len(r.text.encode().split())
    assert all(n <= 3 * size[d] for d, n in taken.items()) and abs(sum(taken.values()) / sum(size.values()) - 1) < 0.05


def test_slots_are_a_permutation(stages):
    slots = sorted(r.slot for r in stages["token_output"][1].select("slot").collect())
    assert slots == list(range(len(slots)))


def test_toxic_documents_go(spark, stages):
    """The stage keeps what the lexicon, asked text by text, scores below 0.3; held-out labels say how well."""
    before, after = stages["toxicity"]
    labels = table(spark, SF, "labels")
    lexicon = toxicity.learn_lexicon(before, labels)
    kept = sorted(r.doc_id for r in before.collect() if lexicon.score(*lexicon.measure(r.text or "")) < 0.3)
    assert sorted(r.doc_id for r in after.collect()) == kept
    toxic = {r.doc_id: r.toxic for r in labels.where("toxic in (0, 1)").collect()}
    clean = [d for d, y in toxic.items() if not y]
    assert len(set(clean) & set(kept)) >= 0.97 * len(clean)


def test_documents_with_benchmark_items_go(spark, stages):
    """Against tiling every pair of a document and an item that share any five words, in plain Python."""
    before, after = stages["decontamination"]
    items = [decontaminated_words(r.text) for r in table(spark, SF, "benchmark").collect()]
    items = [x for x in items if x]
    starts = {}
    for n, x in enumerate(items):
        for i in range(max(1, len(x) - 4)):
            starts.setdefault(tuple(x[i : i + 5]), set()).add(n)
    gone = set()
    for r in before.collect():
        w = decontaminated_words(r.text)
        near = set().union(*(starts.get(tuple(w[i : i + k]), ()) for k in range(1, 6) for i in range(len(w) - k + 1)))
        if any(longest_first(items[n], w) >= 0.8 * len(items[n]) for n in near):
            gone.add(r.doc_id)
    assert gone and {r.doc_id for r in before.collect()} - {r.doc_id for r in after.collect()} == gone


def decontaminated_words(text):
    marks = string.punctuation.encode()
    return (text or "").encode().lower().translate(bytes.maketrans(marks, b" " * len(marks))).split()


def longest_first(item, text):
    """Words of the item covered by tiles of five words or more, the longest first, found by looking up single words."""
    least, used_a, used_b, covered = min(5, len(item)), set(), set(), 0
    at = {}
    for j, w in enumerate(text):
        at.setdefault(w, []).append(j)
    while True:
        best = (0, 0, 0)
        for i in range(len(item)):
            for j in at.get(item[i], ()):
                n = 0
                while i + n < len(item) and j + n < len(text) and item[i + n] == text[j + n] and i + n not in used_a and j + n not in used_b:
                    n += 1
                best = max(best, (n, -i, -j))
        n, i, j = best[0], -best[1], -best[2]
        if n < least:
            return covered
        used_a.update(range(i, i + n))
        used_b.update(range(j, j + n))
        covered += n


def test_empty_tables(spark, tmp_path):
    for name in ("documents", "labels", "benchmark"):
        table(spark, SF, name).limit(0).write.parquet(str(tmp_path / f"{name}.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
