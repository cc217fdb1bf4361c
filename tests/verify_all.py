"""python tests/verify_all.py [NAME...]: every registered query at sf0.01 against its SQL, with seconds."""

import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

import __spark_entry__ as entry
from ballgraph.session import local_session
from oracle import differs

if __name__ == "__main__":
    spark, sf = local_session(8, 8), "/root/testdata/sf0.01"
    sql, total = entry.oracle_sql(), 0.0
    for name, query in entry.queries().items():
        if len(sys.argv) > 1 and not any(name.startswith(x) for x in sys.argv[1:]):
            continue
        began = time.time()
        try:
            said = differs(spark, query, sql[name], sf) if name in sql else f"rows only: {query(spark, sf).count()}"
        except Exception as e:  # a failing query is reported, the rest still run
            said = f"{type(e).__name__}: {str(e)[:300]}"
        total += time.time() - began
        print(f"{name}: {said or 'ok'} ({time.time() - began:.1f} s, {total:.0f} s in all)", flush=True)
