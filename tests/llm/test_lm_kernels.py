import numpy as np
import pytest

from equicenter.llm import lm_scoring


def net(scale=1.0):
    rng = np.random.default_rng(4)
    n = lm_scoring.Net(np.arange(1.0, lm_scoring.CLASSES + 1))
    n.context, n.target = (rng.normal(0, scale, x.shape).astype(np.float32) for x in (n.context, n.target))
    return n


@pytest.mark.parametrize("scale", [0.1, 1.0, 12.0])
def test_class_probabilities_equal_double_precision(scale):
    """The largest scale has scores whose exponentials are beyond single precision in both directions."""
    n, rng = net(scale), np.random.default_rng(5)
    n.bias -= 200 if scale > 10 else 0
    classes = rng.integers(0, lm_scoring.CLASSES, 3000)
    places = np.arange(lm_scoring.ORDER, 3000)
    h = sum(n.context[classes[places - 1 - j]].astype(float) * n.scale[j] for j in range(lm_scoring.ORDER))
    scores = h @ n.target.T.astype(float) + n.bias
    top = scores.max(1, keepdims=True)
    plain = (scores - top - np.log(np.exp(scores - top).sum(1, keepdims=True)))[np.arange(len(places)), classes[places]] / np.log(10)
    assert np.allclose(n.log10(classes, places), plain, rtol=1e-4, atol=1e-4)
    assert np.array_equal(n.log10(classes, places), n.log10(classes, places, rows=1024))


def test_training_encodes_without_counts():
    """Classes and places are those of scoring; no word is looked up in the counts."""
    words = [b"the", b"of", b"word"]
    v = lm_scoring.Vocabulary({w: i for i, w in enumerate(words)}, np.empty(0, np.int64), np.array([5.0, 4.0, 3.0]), 14, 4, 2, np.ones(lm_scoring.GROUPS), np.ones(lm_scoring.GROUPS), np.ones(lm_scoring.CLASSES))
    v.prepare()
    texts = ["The word of x\ty", None, "", "été of of"]
    full, brief = lm_scoring.encode(v, texts), lm_scoring.encode(v, texts, counted=False)
    assert np.array_equal(full.classes, brief.classes) and np.array_equal(full.places, brief.places)
    assert not len(brief.known_count) and not brief.rare
    assert full.known_count.tolist() == [5, 3, 4, -1, -1, 2, 2, 2, -1, 4, 4, 2] and len(full.rare) == 3
    rows = np.arange(12.0 * lm_scoring.DIM).reshape(12, -1)
    index = np.array([3, 0, 3, 1, 1, 1, 9, 9, 0, 3, 2, 255])
    assert np.array_equal(lm_scoring.summed(index, rows), np.stack([rows[index == c].sum(0) for c in range(lm_scoring.CLASSES)]))
