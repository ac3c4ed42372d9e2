"""Registered queries of the library and the SQL that states the same rows."""

from . import analysis, chunking, fits, learn, more, segment, workloads

QUERIES = {**segment.Q, **chunking.Q, **workloads.Q, **more.Q, **analysis.Q, **learn.Q, **fits.Q}
SQL = {**segment.SQL, **chunking.SQL, **workloads.SQL, **more.SQL, **analysis.SQL}
