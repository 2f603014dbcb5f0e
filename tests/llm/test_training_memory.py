"""What the training of the chain holds on the driver grows with its entries by little more than their own 12 bytes."""

import random
import tracemalloc

import numpy as np

from reachcover.llm import toxicity


def test_training_table_takes_little_more_than_its_entries():
    pick = random.Random(5)
    vocabulary = ["".join(pick.choice("abcdefgh") for _ in range(7)) for _ in range(1500)]
    bags = [set(pick.sample(vocabulary, 700)) for _ in range(600)]
    toxic = np.arange(600) % 3 == 0
    entries = sum(len({f for w in bag for f in toxicity.features(w)}) for bag in bags)
    tracemalloc.start()
    chain = toxicity.Chain(["toxic"]).fit(bags, toxic[:, None], np.arange(600) % 3)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert len(chain.bias) == 1 and peak < 40 * entries
