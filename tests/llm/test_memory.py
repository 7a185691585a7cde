from triplegrid.llm import common


def test_workers_give_memory_back_when_a_task_ends(monkeypatch):
    """At the end and when the reader stops early, since the worker lives on."""
    calls = []
    monkeypatch.setattr(common, "give_back", lambda: calls.append(1))
    doubled = common.trimmed(lambda batches: (2 * b for b in batches))
    assert list(doubled(iter([1, 2]))) == [2, 4] and calls == [1]
    early = doubled(iter([1, 2]))
    assert next(early) == 2 and calls == [1]
    early.close()
    assert calls == [1, 1]


def test_give_back_is_harmless():
    common.give_back()


def test_tasks_of_another_kind_find_nothing_held(monkeypatch):
    """The encoder's pieces stay for the next task that encodes, and go when any other begins."""
    from triplegrid.llm import token_shards

    held = common.HELD[token_shards.ENCODERS]
    monkeypatch.setitem(held, "some", object())
    assert list(common.trimmed(lambda b: b, token_shards.ENCODERS)(iter([1]))) == [1] and "some" in held
    assert list(common.trimmed(lambda b: b)(iter([1]))) == [1] and "some" not in held
