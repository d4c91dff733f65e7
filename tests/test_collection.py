"""The whole tree of tests is collected at once: no two modules share a name."""

import os
import subprocess
import sys


def test_every_file_is_collected():
    here = os.path.dirname(os.path.abspath(__file__))
    out = subprocess.run([sys.executable, "-m", "pytest", here, "--collect-only", "-q", "-p", "no:cacheprovider"], capture_output=True, text=True)
    assert out.returncode == 0, out.stdout[-2000:]
    files = {f for top, _, names in os.walk(here) for f in names if f.startswith("test_") and f.endswith(".py")}
    assert all(f"{f}::" in out.stdout for f in files)
