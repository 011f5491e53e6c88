"""Queues of losses: a task sends on only what a queue can still hold."""

import pandas as pd

from gramloom.plans import catalog, store, streams
from gramloom.streaming import online


def test_a_task_sends_the_last_losses_and_how_many_there_were():
    frame = pd.DataFrame({"n": 2, "parameter": 4.0, "off": [5, 1, 9, 3, 7, 2], "loss": [0.5, 0.1, 0.9, 0.3, 0.7, 0.2]})
    other = frame.assign(n=3)
    got = pd.concat(online.newest(3)([frame[:4], pd.concat([frame[4:], other])]))
    assert len(got) == 6 and got.groupby("n")["seen"].sum().tolist() == [6, 6]
    for _, rows in got.groupby("n"):
        assert sorted(rows["off"]) == [5, 7, 9] and sorted(rows["loss"]) == [0.5, 0.7, 0.9]


def test_no_loss_is_written(spark, sf_tiny, monkeypatch):
    """Before, every loss was written twice and went to its queue's one task."""
    sent = []
    monkeypatch.setattr(streams.online, "drain", lambda rows, each, checkpoint, mode="append", f=online.drain: sent.append(rows) or f(rows, each, checkpoint, mode))
    rows = catalog.QUERIES["stream_loss_queues"](spark, sf_tiny).collect()
    assert len(rows) == 24 and len({r.seen for r in rows}) == 1 and len(sent) == streams.PARTS
    assert not any("losses" in key for key in store._tables)
    assert streams.asof(spark, sf_tiny).count() == rows[0].seen
