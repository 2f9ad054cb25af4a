"""Connected-component labelling and read binning as DataFrame plans."""

__version__ = "0.1.0"
