"""Windows over streams of logins."""
