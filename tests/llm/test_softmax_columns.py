"""op4's softmax over a node's children, folded column by column."""

import numpy as np

from spellgraph.llm import maxent


def test_folds_equal_reductions():
    p = np.random.default_rng(1).normal(size=(5000, maxent.BRANCH)).astype(np.float32)
    p[::7, 2:] = maxent.ABSENT
    assert (maxent._folded(p, np.maximum) == p.max(1, keepdims=True)).all()
    q = np.exp(p - p.max(1, keepdims=True))
    assert (maxent._folded(q, np.add) == q.sum(1, keepdims=True)).all()
