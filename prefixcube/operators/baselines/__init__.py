"""The methods that the sweep is compared with, re-created from public knowledge; all are exact."""
