"""Pure-Python kernels that run inside grouped and partition maps; no Spark in here."""
