"""Arrow functions, aggregates and table functions over lists."""
