"""boundq: aggregate answers with bounded error or bounded time on Spark DataFrames."""
