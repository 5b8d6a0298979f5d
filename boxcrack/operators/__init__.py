"""The index, the methods that it is compared with, joins and measures."""
