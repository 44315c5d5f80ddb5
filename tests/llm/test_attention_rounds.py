"""A round of training makes the windows of its own share alone; logits within classes are taken together."""

import numpy as np

from quadlets.llm.attention import BEFORE, CONTEXT, Attention, before_counts, log_share


def model_of(ids):
    return Attention.for_counts(before_counts(ids, np.array([len(ids)]), int(ids.max()) + 10).reshape(-1, BEFORE))


def test_a_round_makes_its_windows_alone(monkeypatch):
    ids, lengths = np.random.default_rng(3).integers(0, 50, 5000), np.array([700, 0, 1, 48, 4251])
    m, made = model_of(ids), []
    whole = m.windows(ids, lengths, CONTEXT)
    plain = Attention.windows

    def watched(self, *args):
        made.append(plain(self, *args))
        return made[-1]

    monkeypatch.setattr(Attention, "windows", watched)
    shown = [(x, at) for turn in range(6) for x, at, _ in m.share(ids, lengths, turn, 6, 1)]
    assert sum(len(x) for x, _ in made) == len(whole[0])
    rows = lambda x, at: sorted(map(tuple, np.concatenate([x, at], 1).tolist()))
    assert rows(*(np.concatenate(p) for p in zip(*shown))) == rows(*whole)


def test_logits_within_classes():
    rng = np.random.default_rng(5)
    m = model_of(rng.integers(0, 400, 20_000))
    target = rng.integers(0, len(m.kind), 700)
    h = rng.normal(0, 0.5, (700, m.weights["leaf"].shape[0])).astype(np.float32)
    order, parts = m.by_class(target)
    h, target = h[order], target[order]
    some, wide, place, every, blocks, mine, sums = m.in_class(h, target, parts)
    want = np.concatenate([log_share(h[x:y] @ m.weights["leaf"][:, a:b], m.leaf[target[x:y]] - a) for a, b, x, y in parts])
    assert len(parts) > 5 and np.allclose(mine - np.log(sums), want, atol=1e-5)
    assert some.tolist() == [k for _, _, x, y in parts for k in range(x, y)] and np.allclose(np.log(every[place]), mine, atol=1e-5)
    assert m.in_class(h, target, [])[-1].size == 0
