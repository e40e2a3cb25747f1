"""Decontamination of heavily edited copies against alignment of all pairs."""

import random

import pytest

from polymap.llm import decontaminate

WORDS = [f"w{i}" for i in range(2000)]


def edited(item, every, start):
    return [f"new{i}" if i % every == start % every else w for i, w in enumerate(item)]


@pytest.mark.parametrize("exact_too", [False, True])
def test_edited_copies_are_found(spark, exact_too):
    draw = random.Random(11)
    items = [(k, [draw.choice(WORDS) for _ in range(35)]) for k in range(1, 13)]
    texts = []
    for k, item in items:
        for start in range(2):
            texts.append([draw.choice(WORDS) for _ in range(40)] + edited(item, 4 + k % 3, start) + [draw.choice(WORDS) for _ in range(40)])
        if exact_too:  # its n-grams are rarer than those which the edited copies keep
            texts.append(item)
    docs = spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(texts)], "doc_id long, text string").repartition(3)
    bench = spark.createDataFrame([(k, " ".join(t)) for k, t in items], "item_id long, text string")
    model = decontaminate.prepare(docs, bench)
    want = set()
    for i, t in enumerate(texts):
        x = model.numbered(decontaminate.pa.array([" ".join(t)]))[0]
        for number, item in zip(model.ids, model.items, strict=True):
            if decontaminate.smith_waterman(item, x)[0] >= 0.5 * len(item):
                want.add((i, number))
    assert len(want) >= 2 * len(items)
    assert {(r["doc_id"], r["item_id"]) for r in decontaminate.contaminated(docs, model).collect()} == want
    assert {r["doc_id"] for r in decontaminate.clean(docs, model).collect()} == set(range(len(texts))) - {i for i, _ in want}
