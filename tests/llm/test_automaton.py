"""The compiled automaton against a test of token pairs and against plain merging."""

import random
from pathlib import Path

from grainwise.llm import bpe


def merged(word, ranks, suffix):
    """A word's tokens by merging the pair of lowest rank, the leftmost first, again and again."""
    parts = [*word[:-1], word[-1] + suffix]
    while len(parts) > 1:
        best = min(range(len(parts) - 1), key=lambda k: (ranks.get((parts[k], parts[k + 1]), 1 << 30), k))
        pair = parts[best], parts[best + 1]
        if pair not in ranks:
            break
        out, k = [], 0
        while k < len(parts):
            if tuple(parts[k : k + 2]) == pair:
                out.append(parts[k] + parts[k + 1])
                k += 2
            else:
                out.append(parts[k])
                k += 1
        parts = out
    return parts


def random_vocabulary(rng, letters, size, suffix):
    vocab = {c: i for i, c in enumerate([*letters, *(c + suffix for c in letters)] if suffix else letters)}
    merges = []
    while len(merges) < size:
        a, b = rng.choice([t for t in vocab if not suffix or not t.endswith(suffix)]), rng.choice(list(vocab))
        if a + b not in vocab and len(a + b) < 9:
            merges.append((a, b))
            vocab[a + b] = len(vocab)
    return vocab, merges


def test_small_automata_tokenize_all_words():
    rng = random.Random(5)
    for suffix in ("", bpe.END):
        for _ in range(40):
            vocab, merges = random_vocabulary(rng, "abc", rng.randrange(1, 25), suffix)
            ranks, coder = {m: k for k, m in enumerate(merges)}, bpe.Automaton(vocab, merges, suffix)
            names = {i: t for t, i in vocab.items()}
            for _ in range(150):
                word = "".join(rng.choice("aab" if rng.random() < 0.5 else "abc") for _ in range(rng.randrange(1, 14)))
                path = coder.encode_word(word)
                assert [names[t] for t in path] == merged(word, ranks, suffix), (merges, word)
                state = 0
                for t in path:  # the path is one of the automaton, from its start
                    assert coder.has_arc(state, t)
                    state = coder.after[t]


def test_arcs_are_the_allowed_pairs():
    """A token may follow another exactly if merging their symbols gives the two of them."""
    rng = random.Random(6)
    for _ in range(25):
        vocab, merges = random_vocabulary(rng, "ab", rng.randrange(1, 14), "")
        ranks, coder = {m: k for k, m in enumerate(merges)}, bpe.Automaton(vocab, merges, "")
        alone = {t for t in vocab if merged(t, ranks, "") == [t]}
        for a in alone:
            for b in alone:
                assert coder.has_arc(coder.after[vocab[a]], vocab[b]) == (merged(a + b, ranks, "") == [a, b]), (merges, a, b)


def test_public_vocabulary_compiles_to_a_table():
    coder = bpe.tokenizer(Path(bpe.public_path()).read_bytes()).automaton
    assert 10_000 < coder.states < 20_000 and coder.table.shape[1] == -(-coder.states // 64) * 8 and len(coder.row) == len(coder.labels) and coder.table.nbytes < 40_000_000
    rng, base = random.Random(7), [i for i in range(512)]
    assert all(coder.has_arc(0, i) for i in base) and all(0 <= coder.after[rng.randrange(49_000)] < coder.states for _ in range(100))
