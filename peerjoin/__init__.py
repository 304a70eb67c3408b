"""Window-function queries evaluated by sorting, by self-join, or by whichever is cheaper."""
