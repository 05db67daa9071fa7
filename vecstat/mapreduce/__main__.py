"""python -m vecstat.mapreduce run config.json"""

from __future__ import annotations

import sys
from pathlib import Path

from ..session import local_session
from .job import run_config

if __name__ == "__main__":
    if len(sys.argv) != 3 or sys.argv[1] != "run":
        sys.exit(__doc__)
    run_config(local_session(), Path(sys.argv[2]).read_text())
