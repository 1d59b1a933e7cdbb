"""semcloak: personalised cloaking of semantic places on Spark DataFrames."""

__version__ = "0.1.0"
