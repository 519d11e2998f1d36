"""Other executors to compare with."""
