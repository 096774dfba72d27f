"""Steps of the distributed sort, and relational operators that share its boundaries."""
