"""What Python workers hold between tasks."""

import re
from pathlib import Path

from chronoclust import _tokenizer_assets
import pytest

from chronoclust.llm import vocabularies
from chronoclust.plans import workers


def held() -> float:
    """MB of this process, without mapped files."""
    return sum(map(int, re.findall(r"\nPss_(?:Anon|Shmem):\s+(\d+)", Path("/proc/self/smaps_rollup").read_text()))) / 1024


@pytest.mark.skipif(workers._trim() is None, reason="needs malloc_trim")
def test_a_task_hands_its_memory_back():
    pins = []

    def run(batches):
        for n in batches:
            blocks = [bytes(60_000) for _ in range(n)]
            pins.append(bytes(60_000))  # behind the blocks: the C library cannot cut them off by itself
            yield len(blocks)

    before = held()
    assert list(workers.tidy(run)([5000])) == [5000]
    assert held() - before < 60


def test_a_worker_keeps_few_words_between_tasks(monkeypatch):
    monkeypatch.setattr(vocabularies, "TOGETHER", 7)
    enc = vocabularies.Encoder(str(_tokenizer_assets.path("word_bpe_49k.json")))
    words = [f"word{chr(97 + i % 26)}{chr(97 + i // 26)}" for i in range(100)]
    enc.ready([words[:10]])
    enc.ready([words])
    right = {w: enc.encode(w) for w in words}
    assert {w: list(memoryview(enc.ids[w]).cast("I")) for w in words} == right
    enc.forget(10)
    assert set(enc.ids) == set(enc.counts) == set(words[:10])
    enc.ready([words])
    assert {w: list(memoryview(enc.ids[w]).cast("I")) for w in words} == right
    assert {w: enc.counts[w] for w in words} == {w: len(i) for w, i in right.items()}
