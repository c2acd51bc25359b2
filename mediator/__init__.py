"""The mediator: source selection and schema mediation as DataFrame plans."""
