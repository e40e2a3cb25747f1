"""What is registered covers the whole mapping set, and no option is without effect."""

import pytest

from polymap import queries
from polymap.operators.methods import OPTIONS, USES, evaluate
from polymap.plans.algebra import target
from polymap.plans.workloads import WORKLOADS
from polymap.sources.catalog import Catalog
from polymap.sources.schemas import PERSON, person_mappings


def test_simple_methods_are_registered_on_all_mappings(monkeypatch):
    seen = []
    monkeypatch.setattr(queries, "mapping_set", lambda schema, h: seen.append(h) or [])
    monkeypatch.setattr(queries, "evaluate", lambda *a, **b: (_ for _ in ()).throw(KeyError))
    monkeypatch.setattr(queries, "Catalog", lambda *a: None)
    for w in WORKLOADS:
        for method in ("per_mapping", "distinct_source", "global_plan"):
            try:
                REGISTERED[f"{w}_{method}"](None, "")
            except KeyError:
                pass
    assert seen == [100] * 30


REGISTERED = queries.registered()[0]


def test_every_option_is_read_or_refused():
    catalog, query = Catalog(None, frames={}), target().scan("Person").where("phone", "=", "1").select("addr")
    for method, used in USES.items():
        for name, values in OPTIONS.items():
            if name not in used:
                other = values[1] if values else -1
                with pytest.raises(ValueError, match="has no option"):
                    evaluate(query, PERSON, person_mappings(), catalog, method, **{name: other})
    for wrong in ({"bounds": "nonsense"}, {"hold": "nonsense"}, {"strategy": "best"}):
        with pytest.raises(ValueError, match="is one of"):
            evaluate(query, PERSON, person_mappings(), catalog, "topk", **wrong)
    with pytest.raises(ValueError, match="unknown option"):
        evaluate(query, PERSON, person_mappings(), catalog, "topk", bound="tight")
