"""The traversal loop, its policies and its stores."""
