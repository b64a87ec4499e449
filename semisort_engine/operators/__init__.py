"""The semisort, its building blocks, its rivals, and the relational operators that rest on it."""
