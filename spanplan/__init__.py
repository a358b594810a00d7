"""spanplan: workload-aware storage layouts for rows that own a range, on PySpark."""
