"""What operators do about detected accounts and addresses."""
