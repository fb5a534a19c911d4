"""The surface for user functions, reducers and table functions."""
