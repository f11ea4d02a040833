"""The other queries stay when something that this subpackage imports is missing."""

import subprocess
import sys

from conftest import ROOT


def test_queries_without_the_tokenizer_files():
    code = "import sys; sys.modules['_tokenizer_assets'] = None; import __spark_entry__ as e; assert 'li_chunk' in e.queries() and 'li_chunk' in e.oracle_sql() and 'pipeline' not in e.queries()"
    subprocess.run([sys.executable, "-c", code], cwd=ROOT, check=True, timeout=120)
