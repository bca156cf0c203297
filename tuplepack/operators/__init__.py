"""Table-level operators: profiles, failures, codes, columnar statistics, expert layouts."""
