"""Join semantics and range-join plans."""
