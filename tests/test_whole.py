"""Queries and workloads take whole corpora, all labels and the library's own settings."""

from __future__ import annotations

import inspect
from types import SimpleNamespace

import pytest

from seqdist import corpora, cotrain, queries


class _Stop(Exception):
    pass


@pytest.mark.parametrize("name, callee", [("cotrain_small", "run"), ("cv_choose_n", "choose_scale")])
def test_registered_loops_are_not_cut(monkeypatch, name, callee):
    seen = {}
    own = inspect.signature(getattr(cotrain, callee))

    def called(*args, **options):
        seen["call"] = {k: v for k, v in own.bind(*args, **options).arguments.items() if own.parameters[k].default is not inspect.Parameter.empty}
        raise _Stop

    monkeypatch.setattr(corpora, "make", lambda spark, d, **options: seen.update(make=options) or SimpleNamespace(labeled=0, u_a=0, u_b=0, dev=0))
    monkeypatch.setattr(cotrain, callee, called)
    with pytest.raises(_Stop):
        queries.QUERIES[name](None, "")
    assert seen == {"make": {}, "call": {}}


def test_workloads_are_not_cut(spark, monkeypatch):
    from seqdist import experiments, io, ner

    for f in vars(experiments).values():
        if inspect.isfunction(f) and f.__module__ == experiments.__name__:
            own = inspect.signature(f).parameters
            assert own["u_chars"].default is None if "u_chars" in own else True
            assert own["twentieths"].default == 20 if "twentieths" in own else True
    monkeypatch.setattr(experiments, "generic_task", lambda spark, labeled, cfg: labeled)
    monkeypatch.setattr(corpora, "documents", lambda spark, d, lo=0, hi=19, lang="en": (lo, hi))
    monkeypatch.setattr(experiments.chunking, "labeled", lambda sents: sents)
    assert experiments.chunks(spark, "") == (0, 19)

    monkeypatch.setattr(cotrain, "run", lambda *a, **b: (_ for _ in ()).throw(_Stop(a)))
    d = "/root/testdata/sf0.001"
    with pytest.raises(_Stop) as stopped:
        experiments.entities(spark, d)
    train, _, u_b, _, _ = stopped.value.args[0]
    docs = io.load(spark, d, "documents", ["doc_id", "text", "source"])
    lines = ner.labeled(docs.where(corpora.source_number(docs["source"]) <= 7).select("doc_id", "text"))
    assert train.select("doc_id", "sent_no").distinct().count() == train.count() >= lines.count()
    assert u_b.where("doc_id >= 0").count() > 0 and u_b.where("doc_id < 0").count() > 0
