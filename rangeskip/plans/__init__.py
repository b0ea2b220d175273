"""Plan building blocks: running sums and neighbours in a global order, and range lookups."""
