"""The pipeline's second stage on null and repeated ids."""

import collections

import corpus_pipeline
from tests.llm.test_text import docs


def test_null_and_repeated_ids(spark):
    near = [" ".join(f"w{i}" for i in range(60)) + f" {x}" for x in "abc"]
    other, third, fourth = (" ".join(f"{p}{i}" for i in range(30)) for p in "uvz")
    rows = [(None, other)] + [(None, t) for t in near] + [(None, near[0])]  # a unique document; a group without ids
    rows += [(7, third), (7, third), (None, third), (9, third)]  # the least id's row repeated
    rows += [(5, fourth), (5, fourth + " x"), (5, other + " " + fourth)]  # an id of several texts, in two groups
    rows += [(3, ""), (3, ""), (None, None)]  # no n-grams, no group
    d = docs(spark, [t for _, t in rows], [i for i, _ in rows])
    out = corpus_pipeline.keep_one_of_each_group(spark, d, None)
    assert out.columns == d.columns
    got = collections.Counter((r["doc_id"], r["text"]) for r in out.collect())
    assert got[(None, other)] == 1 and sum(got[(None, t)] for t in near) == 1
    assert got[(7, third)] == 1 and got[(None, third)] == got[(9, third)] == 0
    assert got[(5, fourth)] + got[(5, fourth + " x")] == 1 and got[(5, other + " " + fourth)] == 1
    assert got[(3, "")] == 2 and got[(None, None)] == 1 and sum(got.values()) == 8
