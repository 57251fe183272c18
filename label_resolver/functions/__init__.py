"""Column-level building blocks: text, sets, SQL functions and user-defined forms."""
