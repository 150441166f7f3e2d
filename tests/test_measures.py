import subprocess
import sys
from pathlib import Path

#: A session that remembers few stages: those skipped in the measured jobs are forgotten before the counts are read.
SESSION = """
from pyspark.sql import SparkSession
from wavegrid.functions.stencil import NINE_INPLACE
from wavegrid.measures.experiments import stage_counts
from wavegrid.operators.waves import run_strips
from wavegrid.sources.grids import synthetic_rows

s = SparkSession.builder.master("local[4]").config("spark.ui.retainedStages", "{kept}").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "4").getOrCreate()
for _ in range({before}):
    s.range(4).collect()
print(stage_counts(s, lambda: run_strips(synthetic_rows(s, 16, 8), NINE_INPLACE, 2, 2, 16))["stages"])
"""


def stages(kept, before=0):
    got = subprocess.run([sys.executable, "-c", SESSION.format(kept=kept, before=before)], cwd=Path(__file__).parents[1], capture_output=True, text=True, timeout=240)
    return got.stdout.strip() or got.stderr


def test_stages_are_counted_in_a_session_that_forgets_skipped_ones():
    every = stages(1000)
    assert every.isdigit() and stages(60, before=70) == every


def test_forgotten_stages_are_not_left_out_silently():
    assert "stages are forgotten" in stages(2)
