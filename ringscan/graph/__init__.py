"""The weighted user-user graph: interchangeable builders."""
