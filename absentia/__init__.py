"""absentia: why is an expected object missing from a spatial keyword top-k, and what small edit brings it in."""
