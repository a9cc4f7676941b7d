"""Supports over windows of an event stream; batch and stream share each expression."""
