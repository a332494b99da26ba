from tilefathom.llm import caches


def test_an_operator_keeps_only_its_own(monkeypatch):
    monkeypatch.setattr(caches, "_HELD", {})
    trims = []
    monkeypatch.setattr(caches, "trim", lambda: trims.append(1))
    own, other = {"a": 1}, {"b": 2}
    caches.register("own", own)
    caches.register("other", other)
    caches.keep_only("own")
    assert (own, other, len(trims)) == ({"a": 1}, {}, 1)
    caches.keep_only("own")
    assert (own, len(trims)) == ({"a": 1}, 1)  # nothing of others: no work for the next task
    caches.keep_only(None)
    assert (own, len(trims)) == ({}, 2)
