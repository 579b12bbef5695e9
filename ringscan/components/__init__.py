"""Connected components by several methods with one result: (user, comp), comp the smallest member."""
