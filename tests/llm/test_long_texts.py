"""One text of 64 MB among small ones: whole texts are processed, and what an operator holds stays bounded."""

import resource
import subprocess
import sys

import pytest

SCRIPT = """
import resource, sys
import numpy as np, pyarrow as pa
from leanarchive.llm import language_id, near_dedup, secrets, suffix_dedup, textbytes, toxicity
np.seterr(over="ignore")
words = np.array([f"w{i}x{i * i % 8191} " for i in range(60_000)])
text = "".join(np.random.default_rng(1).permutation(np.tile(words, 110)))[: 64 << 20]
text = text[:-200] + " you idiot token=abcdefgh " + text[:174]
array = pa.array(["small text of a few words", text, "another one"], type=pa.large_string())
data, offsets = textbytes.column(array)
base = resource.getrusage(resource.RUSAGE_SELF).ru_maxrss
what = sys.argv[1]
if what == "near":
    sets = textbytes.shingle_sets(data, offsets)
    print(len(sets[0]), len(sets[1]) > 5_000_000, len(sets[2]))
elif what == "language":
    model = language_id.train(["the cat sat on the mat"] * 5 + ["der hund und die katze"] * 5, ["en"] * 5 + ["de"] * 5)
    at = model.scores(data, offsets).argmax(axis=1)
    print(at[0], len(at), len(model.heard.familiar(data, offsets, model.usual, at)))
elif what == "toxicity":
    scorer = toxicity.train([], [])
    print(*(scorer.scores(data, offsets) > 0.7))
elif what == "suffix":
    n = sum(int(n.sum()) for _, _, n, _, _ in suffix_dedup.bounded_runs(data, offsets, 100))
    print(n == len(text) - 99)
elif what == "secrets":
    print(*secrets.suspects(data, offsets), [s for s in secrets.spans_of(text) if s[2] == "assign"][-1][1] == text.index("token=") + len("token=abcdefgh"))
print((resource.getrusage(resource.RUSAGE_SELF).ru_maxrss - base) / 1024)
"""


@pytest.mark.parametrize(
    ("what", "said", "most"),
    [("near", "2 True 1", 700), ("language", "0 3 3", 200), ("toxicity", "False True False", 450), ("suffix", "True", 200), ("secrets", "False True False True", 700)],
)
def test_long_text(what, said, most):
    """most: MB beyond the text's own."""
    assert resource.RUSAGE_SELF == 0
    out = subprocess.run([sys.executable, "-c", SCRIPT, what], capture_output=True, text=True, timeout=600)
    assert out.returncode == 0, out.stderr[-2000:]
    first, grown = out.stdout.strip().split("\n")
    assert float(grown) < most, grown
    if what == "language":
        assert first.split()[1:] == ["3", "3"]
    else:
        assert first == said
